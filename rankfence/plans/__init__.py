"""Workloads, measured profiles and the registered queries."""
