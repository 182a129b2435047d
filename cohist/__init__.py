"""Historical cohesion on Spark: cohesive vertex groups of a temporal graph in any time window."""
