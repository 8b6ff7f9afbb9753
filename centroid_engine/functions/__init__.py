"""Column functions: distances, portable mixing, SQL functions and table functions."""
