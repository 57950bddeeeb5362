"""Readers of the given tables and the query logs derived from them."""
