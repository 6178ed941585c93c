"""Scalar rules and column expressions."""
