"""sprintframe: splitter sort, partitioning, collectives and measures on Spark DataFrames."""
