"""Workloads, reports and the registered queries."""
