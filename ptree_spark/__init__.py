"""Selective, parallel analysis of very large JSON on Spark."""
