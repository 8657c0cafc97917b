"""Column functions: occurrence, canonical form, scores, text, and their SQL names."""
