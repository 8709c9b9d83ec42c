"""Column expressions, pandas UDFs and UDTFs."""
