"""Audit of public-transport stop tags on Spark."""
