"""Band joins and the operators around them, planned for Spark."""
