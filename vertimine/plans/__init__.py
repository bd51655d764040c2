"""plans of the itemset engine."""
