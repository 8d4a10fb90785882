"""Layout-switching graph-network engine on Spark DataFrames."""
