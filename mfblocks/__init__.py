"""Block-partitioned matrix factorization on Spark DataFrames."""
