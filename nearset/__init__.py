"""Cohesive itemsets in long event sequences, on Spark DataFrames."""
