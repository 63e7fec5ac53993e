"""plans of the table-structure engine."""
