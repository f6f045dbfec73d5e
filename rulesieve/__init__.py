"""Sampled, parallel discovery of data-quality rules across tables, on Spark."""
