"""twoscan: frequent itemsets and association rules in at most two scans, on Spark DataFrames."""
