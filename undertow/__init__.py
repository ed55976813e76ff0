"""Subsequence matching for time series on Spark."""
