"""Contrast patterns over mixed, streaming data on Spark."""
