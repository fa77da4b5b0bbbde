"""Column functions over names."""
