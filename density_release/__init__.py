"""Private spatio-temporal density release on Spark DataFrames."""
