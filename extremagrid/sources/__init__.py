"""Fields on the given tables, and the tile data source."""
