"""Fan-out schedules, relational twins, workloads and measures."""
