"""Half-approximate matching and owner-computes graph iterations on Spark DataFrames."""
