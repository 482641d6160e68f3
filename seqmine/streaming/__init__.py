"""streaming of the mining engine."""
