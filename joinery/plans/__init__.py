"""Workloads and registered queries with their SQL."""
