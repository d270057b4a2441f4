"""Event logs from the given tables, from text, and from planted machines."""
