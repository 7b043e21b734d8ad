"""Statistics, user functions and SQL functions."""
