"""Queries: their form, building, reading and checking."""
