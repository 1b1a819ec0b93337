"""Coordinated hash sampling for Spark: families, samples, estimators, a reliability lab."""

__version__ = "0.1.0"
