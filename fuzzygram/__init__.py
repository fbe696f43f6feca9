"""Approximate string queries under edit distance for Spark."""
