"""operators of the catchment engine."""
