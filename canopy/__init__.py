"""canopy: tree edit distance at scale on Spark."""
