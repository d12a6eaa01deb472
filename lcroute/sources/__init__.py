"""Sources of the routing engine."""
