"""Column functions, UDFs, UDAFs and UDTFs."""
