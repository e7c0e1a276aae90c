"""gridweave: one-round multiway joins and training-data operators on Spark DataFrames."""
