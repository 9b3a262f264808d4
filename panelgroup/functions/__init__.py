"""Numeric functions that run on the driver or inside one task."""
