"""Window counts over planar points, on Spark DataFrames."""
