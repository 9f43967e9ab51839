"""Scalar, aggregate and table functions on intervals."""
