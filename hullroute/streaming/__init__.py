"""Growing point sets as streams."""
