"""Temporal association rules on Spark: mine once, then explore over support, confidence and time."""
