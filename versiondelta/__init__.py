"""Compare two versions of a set of entities and triples, at scale, on Spark DataFrames."""
