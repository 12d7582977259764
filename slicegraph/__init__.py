"""Feature-sliced graph learning and relational analytics on Spark DataFrames."""
