"""Property graphs as two tables, neighbourhood steps as joins and group-bys, on Spark."""
