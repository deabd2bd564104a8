"""The three rules by which annotations travel."""
