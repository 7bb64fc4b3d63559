"""Column functions and value domains."""
