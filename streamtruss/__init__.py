"""Communities over sliding windows of directed edge streams, on Spark DataFrames."""
