"""operators of the snapshot engine."""
