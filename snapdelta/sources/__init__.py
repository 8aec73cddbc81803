"""sources of the snapshot engine."""
