"""Driver-side plans: rules, equations, expressions, automata."""
