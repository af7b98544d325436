"""functions of the level-set engine."""
