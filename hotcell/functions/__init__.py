"""Geometry and combination arithmetic, on the driver and as columns."""
