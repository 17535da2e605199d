"""Workloads, experiments, and the planner's choices."""
