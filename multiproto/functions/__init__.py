"""Part of multiproto."""
