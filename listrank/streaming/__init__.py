"""Posting lists kept from event streams."""
