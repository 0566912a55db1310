"""Scalar expressions, user-defined functions and table functions of the engine."""
