"""Multi-step plans: crawls, workloads, the query catalog."""
