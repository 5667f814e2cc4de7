"""Operators: blocking families, smoothing, scans, bin joins, comparison, baselines, relational helpers."""
