"""Scalar helpers and column expressions."""
