"""Column functions on vectors, and functions and table functions registered for SQL."""

from private_series.functions.vectors import dist2, dot, norm2, smooth_circular, vec_add, vec_scale, vec_sub

__all__ = ["dist2", "dot", "norm2", "smooth_circular", "vec_add", "vec_scale", "vec_sub"]
