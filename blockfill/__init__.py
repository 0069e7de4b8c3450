"""Recovery of missing blocks in correlated series, and SQL:2011 windows, on Spark DataFrames."""
