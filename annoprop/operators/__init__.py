"""Table operators that keep cells and their annotations together."""
