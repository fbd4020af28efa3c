"""Expected multiplicities over uncertain tables, on Spark."""
