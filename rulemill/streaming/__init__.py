"""Streaming forms of the views and counts, checked against batch results over the same rows."""
