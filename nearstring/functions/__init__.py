"""Column functions: grams, bounds, distances."""
