"""Cost model, strategy choice, run measures, generated SQL and the workloads."""
