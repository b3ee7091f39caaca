"""Extraction and mention statistics on streams."""
