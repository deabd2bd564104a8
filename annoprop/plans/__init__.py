"""Spark plans that answer a query."""
