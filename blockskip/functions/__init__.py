"""Predicate algebra and bit vectors."""
