"""Column expressions: weights, widths, nodes."""
