"""Where vectors come from: stored tables, derived workloads, splits, and a data source of random objects."""
