"""Whole analyses: measures, workloads, reports, SQL entry."""
