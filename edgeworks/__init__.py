"""Graph analytics on Spark DataFrames with end-to-end cost accounting."""
