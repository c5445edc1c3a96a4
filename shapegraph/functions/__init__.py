"""Scalar functions over terms, and the user-function surface."""
