"""Workload-driven block layout and skip-aware scans for Spark."""
