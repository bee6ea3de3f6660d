"""Windowed and incremental thresholds over event streams."""
