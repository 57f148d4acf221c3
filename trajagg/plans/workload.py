"""Random box workloads in the shape of the experiments: equal boxes at seeded places, sets of three overlapping queries, ratio grids."""

from __future__ import annotations

import hashlib

from ..sources.mappings import Domain
from .cover import Query

RATIOS = (1, 2, 4, 8, 16, 32, 64, 128, 256)  # thousandths of the covered leaves: 0.1 % to 25.6 %
SIDES, WINDOWS = (0.90, 0.75, 0.60), ((0.0, 0.5), (0.25, 0.75), (0.5, 1.0))


def unit(seed: int, *key) -> float:
    """A number in [0, 1) for (seed, key ...)."""
    return int(hashlib.md5(":".join(map(str, (seed, *key))).encode()).hexdigest()[:13], 16) / 16.0**13


def box(d: Domain, side: float, window: tuple[float, float], seed: int, key, qid: int, ranges=()) -> Query:
    """A box of ``side`` of each spatial extent at a seeded place, over a share of the time domain."""
    ux, uy = unit(seed, key, "x") * (1 - side), unit(seed, key, "y") * (1 - side)
    w, h, s = d.x1 - d.x0, d.y1 - d.y0, d.t1 - d.t0
    return Query(qid, (d.x0 + ux * w, d.x0 + (ux + side) * w), (d.y0 + uy * h, d.y0 + (uy + side) * h), (d.t0 + int(window[0] * s), d.t0 + int(window[1] * s)), ranges)


def single_queries(d: Domain, count: int, side: float = 0.90, seed: int = 11) -> list[Query]:
    """Boxes of one size over all time."""
    return [box(d, side, (0.0, 1.0), seed, k, k + 1) for k in range(count)]


def query_sets(d: Domain, count: int, seed: int = 13) -> list[list[Query]]:
    """Sets of three boxes of falling size over overlapping times."""
    return [[box(d, side, window, seed, (k, j), 3 * k + j + 1) for j, (side, window) in enumerate(zip(SIDES, WINDOWS, strict=True))] for k in range(count)]
