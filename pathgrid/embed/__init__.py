"""Placing nodes on the plane from displacement measurements."""
