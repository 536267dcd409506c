"""Linguistic summaries of large tables on Spark."""
