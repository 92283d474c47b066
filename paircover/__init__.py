"""Pair covers of point sets on Spark."""
