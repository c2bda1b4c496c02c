"""Query plans, workloads, measures and the registry of queries."""
