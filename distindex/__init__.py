"""Distributed inverted-index organizations on Spark: layouts, searches, models and cost."""
