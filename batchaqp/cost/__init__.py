"""Cost: a model of the circuits that the secure versions need, and meters of what Spark runs."""
