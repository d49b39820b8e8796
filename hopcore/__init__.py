"""Distance-generalised core decomposition on Spark DataFrames."""
