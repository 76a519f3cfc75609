"""Analytic fields as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def corner_field(x: Column, y: Column, z: Column | None = None) -> Column:
    """Harmonic and steep at the corner (1, 1); with z damped linearly."""
    value = F.cos(2 * math.pi * (x - y)) * F.sinh(2 * math.pi * (x + y + 2)) / F.lit(math.sinh(8 * math.pi))
    return value if z is None else value * (1 + z) / 2


def moving_peak(x: Column, y: Column, t) -> Column:
    """Peak of height 1 at x = y = -t."""
    t = t if isinstance(t, Column) else F.lit(float(t))
    return 1 / (1 + 100 * (x + t) * (x + t) + 100 * (y + t) * (y + t))


def hilbert_key(x, y, bits: int):
    """Position of lattice points along a Hilbert curve of side 2**bits; arrays in, array out."""
    import numpy as np

    x, y = np.asarray(x, np.int64).copy(), np.asarray(y, np.int64).copy()
    d = np.zeros(len(x), np.int64)
    s = 1 << (bits - 1)
    while s:
        rx, ry = (x & s > 0).astype(np.int64), (y & s > 0).astype(np.int64)
        d += s * s * ((3 * rx) ^ ry)
        flip = (ry == 0) & (rx == 1)
        x, y = np.where(flip, (s * 2 - 1) - x & (s * 2 - 1), x), np.where(flip, (s * 2 - 1) - y & (s * 2 - 1), y)
        x, y = np.where(ry == 0, y, x), np.where(ry == 0, x, y)
        x, y = x & (s - 1), y & (s - 1)
        s >>= 1
    return d
