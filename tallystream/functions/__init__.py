"""Scalar formulas and column expressions."""
