"""Column functions: lane masks and SQL functions."""
