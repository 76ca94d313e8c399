"""Ordering keys, SQL functions, Arrow UDFs and table functions."""
