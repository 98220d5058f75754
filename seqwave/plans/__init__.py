"""Query pieces, plan choice, workloads and the registry of queries."""
