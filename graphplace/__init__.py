"""graphplace: placing request graphs on one large physical graph, written for Spark DataFrames."""
