"""plans of the snapshot engine."""
