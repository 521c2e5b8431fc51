"""pairdist: exact edit distance between all pairs of strings, on Spark."""
