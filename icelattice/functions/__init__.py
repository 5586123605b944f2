"""Scalar, array and cell functions, UDFs and UDTFs."""
