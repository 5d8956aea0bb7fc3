"""Run generation and external sorting on Spark."""
