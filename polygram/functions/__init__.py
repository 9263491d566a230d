"""Column functions: text, grams, set similarity."""
