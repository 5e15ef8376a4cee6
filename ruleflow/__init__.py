"""Queries over recursive rules on Spark tables, evaluated on demand."""
