"""functions of the snapshot engine."""
