"""Online frequent-itemset mining with support intervals, on Spark."""
