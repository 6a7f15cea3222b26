"""Ranked schema integration on Spark."""
