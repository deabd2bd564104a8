"""How annotated relations are stored, read and written."""
