"""From a carry list to plain select-project-join queries."""
