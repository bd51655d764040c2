"""functions of the itemset engine."""
