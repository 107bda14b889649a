"""Order-preserving storage and querying of tree documents on Spark DataFrames."""
