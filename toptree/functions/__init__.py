"""Functions for users: SQL expressions, pandas UDFs, aggregates and table functions."""
