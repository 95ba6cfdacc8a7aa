"""Choice of plans, workloads, measures and the user-facing front."""
