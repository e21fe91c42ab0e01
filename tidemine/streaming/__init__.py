"""The first pass on streams."""
