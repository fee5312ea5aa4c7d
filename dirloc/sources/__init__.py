"""Sources of the directional-location engine."""
