"""Index methods, baselines, measures and workloads."""
