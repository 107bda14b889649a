"""Trees from tables, markup and streams."""
