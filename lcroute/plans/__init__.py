"""Plans of the routing engine."""
