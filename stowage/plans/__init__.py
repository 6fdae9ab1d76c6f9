"""Plan builders that choose a physical strategy, and the query registry."""
