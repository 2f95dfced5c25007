"""Level-wise drivers, the planner, measures and baselines."""
