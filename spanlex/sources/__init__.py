"""Readers of tables, rule files and markup."""
