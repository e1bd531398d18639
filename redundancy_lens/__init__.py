"""Structure and redundancy mining on Spark DataFrames."""
