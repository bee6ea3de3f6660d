"""Cohesive cores of probabilistic graphs on Spark."""
