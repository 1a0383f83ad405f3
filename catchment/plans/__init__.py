"""plans of the catchment engine."""
