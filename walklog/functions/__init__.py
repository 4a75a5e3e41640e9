"""Columns, predicates and table functions for terms."""
