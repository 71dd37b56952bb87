"""Scalar functions, SQL functions and table functions."""
