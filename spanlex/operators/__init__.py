"""Relational operators of dictionary extraction."""
