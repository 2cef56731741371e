"""Key distributions as SQL expressions, table functions and SQL functions."""
