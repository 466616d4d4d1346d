"""Entity resolution between two very large taxonomies, on Spark DataFrames."""
