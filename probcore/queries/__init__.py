"""Registered queries by topic, each with reference SQL where SQL can express it."""
