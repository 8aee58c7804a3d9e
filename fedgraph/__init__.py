"""Federated graph-pattern queries over partitioned collections of triples, as Spark DataFrames."""
