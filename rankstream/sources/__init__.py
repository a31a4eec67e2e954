"""Readers, writers and arrival orders."""
