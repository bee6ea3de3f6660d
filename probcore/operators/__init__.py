"""Operators on uncertain graphs and their answers."""
