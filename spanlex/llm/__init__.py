"""Training-data operators: secrets, personal data, quality, near duplicates,
URL rules, token counts, repeated passages, benchmark leaks and byte-level BPE.

Nothing outside this subpackage imports it.
"""
