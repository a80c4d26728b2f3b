"""Planner, SQL surface, workloads and measures."""
