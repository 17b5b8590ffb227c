"""Registered queries over the given tables, with their oracles."""
