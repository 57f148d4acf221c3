"""Scalar expressions shared by plans: portable draws, Z-order codes, distances."""

from __future__ import annotations

from pyspark.sql import functions as F

EARTH_MILES = 3958.8


def draw(seed: int, *key):
    """A uniform 60-bit integer for (seed, key ...): the first 15 hexadecimal digits of an MD5.  The same in every engine and for any partitioning."""
    text = F.concat_ws(":", F.lit(str(seed)), *(k.cast("string") for k in key))
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def z_order(ix, iy, depth: int):
    """Bits of ix and iy interleaved, iy above ix."""
    out = F.lit(0).cast("long")
    for b in range(depth):
        out = out + F.shiftleft(F.shiftright(ix.cast("long"), b).bitwiseAND(F.lit(1)), 2 * b) + F.shiftleft(F.shiftright(iy.cast("long"), b).bitwiseAND(F.lit(1)), 2 * b + 1)
    return out


def euclid(x0, y0, x1, y1):
    return F.sqrt((x1 - x0) * (x1 - x0) + (y1 - y0) * (y1 - y0))


def haversine(lon0, lat0, lon1, lat1, radius: float = EARTH_MILES):
    """Great-circle distance of degrees."""
    a = F.pow(F.sin(F.radians(lat1 - lat0) / 2), 2) + F.cos(F.radians(lat0)) * F.cos(F.radians(lat1)) * F.pow(F.sin(F.radians(lon1 - lon0) / 2), 2)
    return 2 * radius * F.asin(F.sqrt(F.least(F.lit(1.0), a)))
