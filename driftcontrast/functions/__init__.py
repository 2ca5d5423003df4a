"""Column expressions, statistics and the few Python functions."""
