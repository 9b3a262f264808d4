"""Iterative methods: embedding, regression, grouping engines, baselines, forecasts and workloads."""
