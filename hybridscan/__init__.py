"""Adaptive index and scan engine for box intersection on Spark."""
