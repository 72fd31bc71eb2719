"""Helpers that shape physical plans: shared scratch tables, connected components, method choice."""
