"""dirloc: directional-location clustering on Spark, for many noisy sightings of few physical objects."""
