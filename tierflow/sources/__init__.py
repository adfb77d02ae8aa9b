"""Sources of the split-route engine."""
