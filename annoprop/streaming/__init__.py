"""Annotated queries over streams."""
