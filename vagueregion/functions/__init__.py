"""Column expressions for planar geometry, and their SQL names."""

from .geometry import cell, cross_sign, diamond_x, diamond_y, distance2, gauss, in_disk, point_segment_distance, power_weight, register, segments_cross

__all__ = ["cell", "cross_sign", "diamond_x", "diamond_y", "distance2", "gauss", "in_disk", "point_segment_distance", "power_weight", "register", "segments_cross"]
