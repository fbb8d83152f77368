"""Query logs, templates, captured plans, generated graphs."""
