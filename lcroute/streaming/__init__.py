"""Streaming of the routing engine."""
