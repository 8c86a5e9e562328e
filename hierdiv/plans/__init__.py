"""Workloads, experiments, and the queries with their oracle SQL."""
