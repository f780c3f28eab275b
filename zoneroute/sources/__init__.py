"""Networks derived from the given tables, edge-list readers and writers."""
