"""Graph-sized work: choosing one column for each table."""
