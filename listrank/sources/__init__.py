"""Posting lists from tables, generated lists, and stored indexes."""
