"""Rule-cascade tokenization on Spark DataFrames."""
