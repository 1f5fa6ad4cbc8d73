"""Sources: the given tables and derived fixtures."""
