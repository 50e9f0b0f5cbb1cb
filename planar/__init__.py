"""Two-dimensional analytics on Spark DataFrames: layouts, pruning, range, nearest and join operators."""
