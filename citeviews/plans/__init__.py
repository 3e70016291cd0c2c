"""Reasoning on queries and views: mappings, implication, covering sets, plans."""
