"""Functions over annotation sets and annotated results."""
