"""Streaming of the directional-location engine."""
