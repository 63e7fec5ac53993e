"""rowsense: table-structure discovery on Spark, from grids of cells to relational schemas."""
