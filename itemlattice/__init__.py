"""Frequent closed itemsets, their lattice and their association rules on Spark DataFrames."""
