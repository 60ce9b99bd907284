"""Reading, writing, and tables that cut a plan's lineage."""
