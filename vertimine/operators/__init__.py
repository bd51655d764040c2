"""operators of the itemset engine."""
