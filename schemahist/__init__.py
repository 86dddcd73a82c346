"""Archiving and querying table histories across evolving schemas on Spark."""
