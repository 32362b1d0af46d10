"""Compositions of operators: whole methods, baselines, measures and workloads."""
