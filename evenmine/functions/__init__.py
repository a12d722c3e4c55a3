"""Column helpers, UDFs and UDTFs."""
