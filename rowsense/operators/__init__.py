"""operators of the table-structure engine."""
