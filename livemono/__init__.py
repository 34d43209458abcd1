"""livemono: live monotone graph analytics on Spark DataFrames."""
