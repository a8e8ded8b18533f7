"""Factorizations and what is built on them."""
