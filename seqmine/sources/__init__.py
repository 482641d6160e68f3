"""sources of the mining engine."""
