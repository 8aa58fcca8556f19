"""Ranking linked pages that are spread over many hosts, on Spark."""
