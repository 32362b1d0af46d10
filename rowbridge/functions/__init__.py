"""Column functions: canonical text, tokens, similarities."""
