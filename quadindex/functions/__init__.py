"""Column functions: codes, geometry, SQL functions."""
