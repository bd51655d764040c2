"""streaming of the itemset engine."""
