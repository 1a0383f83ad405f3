"""sources of the catchment engine."""
