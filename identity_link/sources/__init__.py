"""Tables, files, models and the worlds built from the given tables."""
