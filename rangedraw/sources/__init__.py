"""Sources: the pool as a data source (pool_source)."""
