"""Fleet, dedup, chunking, layout, cache and compression operators."""
