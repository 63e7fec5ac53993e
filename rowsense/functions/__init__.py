"""functions of the table-structure engine."""
