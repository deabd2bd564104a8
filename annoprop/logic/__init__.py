"""What follows from a query without looking at data."""
