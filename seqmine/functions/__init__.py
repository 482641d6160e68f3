"""functions of the mining engine."""
