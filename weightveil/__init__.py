"""Edge-weight anonymization of large graphs, built on Spark DataFrames."""
