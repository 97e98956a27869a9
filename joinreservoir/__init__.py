"""Always-readable random samples of many-table joins, kept fresh under inserts and deletes, on Spark."""
