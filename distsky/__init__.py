"""Part of the distance-skyline engine."""
