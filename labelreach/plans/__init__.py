"""Index builder, sweep, baselines, cost model, workloads."""
