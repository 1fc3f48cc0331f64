"""Column functions, measures and Arrow functions."""
