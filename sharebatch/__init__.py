"""Work-sharing batch analytics on Spark."""
