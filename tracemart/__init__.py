"""Analytics over very large collections of small measured graphs, on Spark DataFrames."""
