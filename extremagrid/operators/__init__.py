"""Methods on rasters: building, lookup, search, regions."""
