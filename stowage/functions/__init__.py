"""Column functions, UDFs and UDTFs."""
