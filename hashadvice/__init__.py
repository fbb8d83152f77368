"""Hash-key advice for distributed tables, from a log of their joins."""
