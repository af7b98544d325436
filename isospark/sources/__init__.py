"""sources of the level-set engine."""
