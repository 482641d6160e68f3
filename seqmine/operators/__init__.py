"""operators of the mining engine."""
