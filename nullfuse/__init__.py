"""Null-aware data fusion for PySpark: subsumption, minimum union and complementation."""
