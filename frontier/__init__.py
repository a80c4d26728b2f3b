"""Frontier (Pareto) queries on Spark: rows that no other row beats on every criterion."""
