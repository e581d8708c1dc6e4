"""Column functions on profiles, steps and paths."""
