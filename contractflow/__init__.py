"""A dataflow engine whose functions carry input contracts and key guarantees, on Spark DataFrames."""
