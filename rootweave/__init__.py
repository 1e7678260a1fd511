"""Connected components and related graph operators, written for Spark DataFrames."""
