"""Workloads, the registered queries, and their SQL."""
