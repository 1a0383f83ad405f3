"""functions of the catchment engine."""
