"""Part of the planar line-map engine."""
