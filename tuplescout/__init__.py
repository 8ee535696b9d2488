"""Query a graph of labelled edges by example tuples of entities, on Spark DataFrames."""
