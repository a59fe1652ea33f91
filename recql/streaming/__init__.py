"""Incremental evaluation and windowed operators on streams."""
