"""Package of the spatial and raster engine."""
