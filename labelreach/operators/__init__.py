"""Graph operators: normalising, independent sets, contraction, pruning, relational queries."""
