"""Graph patterns answered as programs over sparse matrices, on Spark DataFrames."""
