"""slicetext: word search over append-only text archives, planned by Spark."""
