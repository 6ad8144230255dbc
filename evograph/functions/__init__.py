"""Columns and small transformations: text and periods."""
