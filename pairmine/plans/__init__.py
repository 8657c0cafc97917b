"""Workloads, queries and their SQL."""
