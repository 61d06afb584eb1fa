"""Part of the map-summary engine."""
