"""Column functions: tokenisation, cleaning rules."""
