"""Point sets, query groups, readers and writers."""
