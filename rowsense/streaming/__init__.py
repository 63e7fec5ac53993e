"""streaming of the table-structure engine."""
