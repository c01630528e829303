"""Label-constrained reachability on Spark: layered index, sweep queries, baselines, measures."""
