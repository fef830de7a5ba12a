"""Graph compression and compressed-graph analytics as PySpark DataFrame programs."""
