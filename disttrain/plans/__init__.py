"""Workloads and the registry of named queries."""
