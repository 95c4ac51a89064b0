"""Graph analytics for skewed degree distributions, native to Spark DataFrames."""
