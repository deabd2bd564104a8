"""Cell annotations carried through queries, on Spark."""
