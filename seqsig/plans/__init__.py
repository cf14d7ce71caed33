"""Index plans, workloads, measures and experiments."""
