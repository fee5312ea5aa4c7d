"""Functions of the directional-location engine."""
