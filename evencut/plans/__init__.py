"""Registered queries and the DuckDB texts that must agree with them."""
