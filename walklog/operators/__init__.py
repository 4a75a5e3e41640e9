"""DataFrame operators: walks, whole relations, n-ary views, other strategies, relational operators."""
