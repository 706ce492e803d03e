"""probmatch: approximate substring matching over uncertain texts, on Spark DataFrames."""
