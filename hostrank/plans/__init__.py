"""Compositions: pipelines, workloads, queries and their SQL."""
