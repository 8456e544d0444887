"""nestpath: grammar-pruned parallel path queries over nested text, on Spark DataFrames."""
