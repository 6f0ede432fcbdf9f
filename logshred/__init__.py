"""logshred: aggregated analysis on pattern-compressed logs, on Spark DataFrames."""
