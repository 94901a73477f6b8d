"""Exact clustering of co-moving streams over sliding windows, for Spark."""
