"""Exact hit-rate curves from reuse distances."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.functions.config import even_width
from hitcurve.operators import curves, reuse


def widths(req: DataFrame, p: int | None, w: int | None, even: bool = False, sizes: DataFrame | None = None) -> tuple[int, int, DataFrame]:
    """(p, w, sizes): the missing one of p and w is taken from the largest number of blocks of a stream; even asks for the even width of approximate curves."""
    if (p is not None and p < 1) or (w is not None and w < 1):
        raise ValueError("p and w must be at least 1")
    sizes = curves.request_count(req) if sizes is None else sizes
    if p is None or w is None:
        n = sizes.agg(F.max("n")).first()[0] or 1
        if p is None and w is None:
            raise ValueError("give p or w")
        w = w or (even_width(n, p) if even else math.ceil(n / p))
        p = p or math.ceil(n / w)
    return p, w, sizes


def curve(req: DataFrame, p: int | None = None, w: int | None = None, method: str = "counted", even: bool = False) -> DataFrame:
    """The exact curve at p points w apart; w=1 gives every cache size, even the points of approximate curves.

    method counted takes the histogram without distances of single requests, others are those of reuse.distance.
    """
    if method != "counted":
        p, w, sizes = widths(req, p, w, even)
        return curves.from_histogram(curves.histogram(reuse.distance(req, method), w), sizes, w, p)
    if p is None and w is None or (p is not None and p < 1) or (w is not None and w < 1):
        raise ValueError("give p or w, at least 1")
    within, items, sizes = reuse.time_blocks(req)
    p, w, sizes = widths(req, p, w, even, sizes)
    return curves.from_histogram(reuse.counted(within, items, w), sizes, w, p)
