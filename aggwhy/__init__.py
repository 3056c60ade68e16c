"""Explains outliers of aggregate queries by influential predicates, on Spark."""
