"""Extraction over unbounded documents."""
