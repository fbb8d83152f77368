"""Reading Spark's plans and their metrics."""
