"""Query streams."""
