"""Label-constrained routing on Spark DataFrames."""
