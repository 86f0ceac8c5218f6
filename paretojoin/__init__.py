"""Pareto (skyline) queries over joins, for Spark."""
