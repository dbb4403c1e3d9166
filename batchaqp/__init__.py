"""Two-stage approximate analytics on Spark: prepared batches of samples offline, fast rescaled answers online."""
