"""Discovery of conditional dependency rules on Spark."""
