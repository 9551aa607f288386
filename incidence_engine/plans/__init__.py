"""How data is laid out: partitioning, hubs, compression."""
