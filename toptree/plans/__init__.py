"""Driver-side planning and the registry of queries."""
