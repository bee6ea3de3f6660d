"""Column expressions and SQL functions for degree probabilities."""
