"""Static geometry: predicates on units, clipping and text forms."""
