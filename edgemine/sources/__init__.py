"""Graph databases from tables, text and generators, and their sinks."""
