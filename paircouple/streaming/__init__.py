"""The miners on streams."""
