"""Walks that answer recursive queries: rules to equations, equations to automata, automata to frontier walks."""
