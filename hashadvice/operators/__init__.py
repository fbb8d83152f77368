"""Data-sized work: graphs, scores, skew, layouts, network cost."""
