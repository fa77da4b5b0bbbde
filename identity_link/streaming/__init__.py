"""Upkeep of the relations on streams."""
