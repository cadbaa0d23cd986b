"""Vote-counting approximate nearest-neighbour search and its relatives on PySpark."""
