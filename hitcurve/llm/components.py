"""Connected components by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hitcurve.storage import discard, materialise


def _least_neighbour(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    """Hang each larger neighbour of a node on the least node of its neighbourhood."""
    both = edges.select("u", "v").union(edges.selectExpr("v AS u", "u AS v"))
    least = _least_neighbour(both).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where("v > u").selectExpr("greatest(v, m) AS u", "least(v, m) AS v").where("u != v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Hang a node and its smaller neighbours on the least of them."""
    down = edges.selectExpr("greatest(u, v) AS u", "least(u, v) AS v")
    least = _least_neighbour(down)
    kept = down.join(least, "u").selectExpr("v AS u", "m AS v")
    own = least.selectExpr("u", "m AS v")
    return kept.union(own).where("u != v").distinct()


def component_labels(links: DataFrame) -> DataFrame:
    """(node, root): each node of links (u, v) with the least node it can reach.

    Each round keeps one row for a node or less and stars always settle, after rounds
    of order log(n) squared; links, nodes and labels stay in tables of the shared
    folder, a round's table goes once the next is written, and only a count and a
    checksum reach the driver.
    """
    edges, path = materialise(links.selectExpr("u", "v"), "links", with_path=True)
    seen = None
    while True:
        mark = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark[0] == 0 or mark == seen:
            break
        seen = mark
        old = path
        edges, path = materialise(_small_star(_large_star(edges)), "stars", with_path=True)
        discard(links.sparkSession, old)
    stars = edges.selectExpr("u AS node", "v AS root")
    return stars.union(edges.selectExpr("v AS node", "v AS root").distinct())
