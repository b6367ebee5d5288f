"""Recurring cohesive communities in temporal graphs, as PySpark plans."""
