"""What the prepared samples are held against. Each baseline answers a workload's query with the same columns."""
