"""Weighted-sample subset-sum estimation as DataFrame operators on Spark."""
