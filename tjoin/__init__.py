"""Multi-way joins over interval-stamped tables, planned as Spark DataFrames."""
