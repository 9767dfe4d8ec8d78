"""Networks derived from the given tables, their layout on disk, and a tile data source."""
