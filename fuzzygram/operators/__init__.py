"""Indexes, list merging, queries, dictionary construction and measures."""
