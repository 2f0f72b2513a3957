"""References that arrive as streams."""
