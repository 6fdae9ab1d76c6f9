"""Table readers, derived fixtures and writers."""
