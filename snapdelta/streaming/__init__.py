"""streaming of the snapshot engine."""
