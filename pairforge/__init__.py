"""pairforge: entity matching between two tables, written for Spark DataFrames."""
