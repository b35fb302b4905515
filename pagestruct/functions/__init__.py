"""Column functions and registered SQL functions."""
