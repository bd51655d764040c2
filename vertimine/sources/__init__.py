"""sources of the itemset engine."""
