"""End-to-end plans, workloads and their SQL."""
