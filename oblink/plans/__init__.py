"""Whole linkages, their cost model and measures, workloads, and the SQL front door."""
