"""plans of the level-set engine."""
