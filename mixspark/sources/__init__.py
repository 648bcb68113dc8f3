"""Table scans, feature builders, generators, layouts and sinks."""
