"""Scalar, geometric and user-defined functions."""
