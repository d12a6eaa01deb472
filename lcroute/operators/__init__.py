"""Operators of the routing engine."""
