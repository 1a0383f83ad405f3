"""streaming of the catchment engine."""
