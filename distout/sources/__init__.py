"""Point sets: adapters over the given tables, generic readers, data tools."""
