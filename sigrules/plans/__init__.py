"""Plan-level helpers: where intermediate tables live and how lineage is cut."""
