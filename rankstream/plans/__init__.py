"""Helpers that shape physical plans: lineage cuts and code shipping."""
