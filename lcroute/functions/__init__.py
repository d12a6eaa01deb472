"""Functions of the routing engine."""
