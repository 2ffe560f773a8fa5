"""Synonym-aware dictionary extraction and training-data operators on Spark."""
