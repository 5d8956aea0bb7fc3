"""Continuous run generation and the streaming operators around it."""
