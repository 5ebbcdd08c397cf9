"""Load-optimal multi-way joins for Spark."""
