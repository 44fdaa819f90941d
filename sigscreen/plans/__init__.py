"""Multi-step plans: the screen-and-confirm pipeline, the join rewrite, workloads."""
