"""Ranking of query answers by pooled, context-dependent preferences, on Spark."""
