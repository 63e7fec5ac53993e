"""sources of the table-structure engine."""
