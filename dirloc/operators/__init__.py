"""Operators of the directional-location engine."""
