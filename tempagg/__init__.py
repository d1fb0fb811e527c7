"""Temporal aggregation for Spark: how an aggregate evolves over the time-line."""
