"""Column functions: patterns, gain, and their SQL forms."""
