"""operators of the level-set engine."""
