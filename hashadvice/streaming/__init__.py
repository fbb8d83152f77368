"""The same methods on streams."""
