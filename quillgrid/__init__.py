"""Workload-adaptive spatial layouts on Spark."""
