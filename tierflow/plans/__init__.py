"""Plans of the split-route engine."""
