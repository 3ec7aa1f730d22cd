"""Noise-aware long-pattern mining over symbol sequences, built on Spark."""
