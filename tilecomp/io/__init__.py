"""Sources, sinks and the array store."""
