"""The constant-time tests, as column expressions and SQL functions."""
