"""streaming of the level-set engine."""
