"""Key-free blocking for entity resolution on Spark DataFrames."""
