"""Column functions of the engine."""

from .columns import array_dot, interval_join, map_add, map_scale

__all__ = ["array_dot", "interval_join", "map_add", "map_scale"]
