"""Methods on graphs, relations, metadata, sources and texts."""
