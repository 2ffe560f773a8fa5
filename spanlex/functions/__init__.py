"""Scalar functions: tokens, exact bounds, similarity measures."""
