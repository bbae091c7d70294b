"""Ingest at once, organise later."""
