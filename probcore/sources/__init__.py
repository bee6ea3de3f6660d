"""Readers and writers of tables, edge lists and compressed rows."""
