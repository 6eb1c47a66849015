"""Company-name recognition in text, built on Spark DataFrames."""
