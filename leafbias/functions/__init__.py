"""Column functions: counted random numbers, binomial inversion, curve keys, geometry."""

from .geometry import box_contains, hilbert_key, log_volume, squared_distance, zkey
from .rng import binomial_inv, distinct_hit, normal01, uniform01

__all__ = ["binomial_inv", "box_contains", "distinct_hit", "hilbert_key", "log_volume", "normal01", "squared_distance", "uniform01", "zkey"]
