"""Map sources: tables folded to rasters, files, tiles."""
