"""Length-normalised short-string search with lazily maintained indexes, on Spark DataFrames."""
