"""Cleaning parallel text at scale with Spark."""
