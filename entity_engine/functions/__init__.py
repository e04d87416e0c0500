"""Column functions: tokens, wildcards, measures."""
