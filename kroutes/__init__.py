"""kroutes: exact k-cheapest loop-free routes to a category, on Spark DataFrames."""
