"""Level-set queries over large scalar fields, for Spark."""
