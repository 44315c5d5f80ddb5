"""quadlets: four-node graphlet analytics on Spark."""
