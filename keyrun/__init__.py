"""keyrun: sorting-centred analytics on Spark DataFrames (see README.md)."""
