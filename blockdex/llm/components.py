"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def _fingerprint(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
    return r["n"], r["x"]


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction of edges (a > b).

    large: every node hands its smallest neighbour to its larger neighbours;
    small: it hands it to itself and its smaller ones."""
    if large:
        near = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = near.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("low"))
        out = near.filter("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b"))
    else:
        low = edges.groupBy("a").agg(F.min("b").alias("low"))
        out = edges.join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b"))
        out = out.unionByName(low.select("a", F.col("low").alias("b")))
    return out.filter("a > b").distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of every node that has a link; root is its component's smallest node.

    ``edges`` has two BIGINT columns a and b in any order; self links and
    repeats are ignored.  Everything stays in tables; only a row count and a
    checksum reach the driver.  An empty input gives an empty table."""
    now = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a > b").distinct(), "links")
    seen = _fingerprint(now)
    for _ in range(max_rounds):
        if not seen[0]:
            break
        now = materialise(_star(_star(now, large=True), large=False), "links")
        was, seen = seen, _fingerprint(now)
        if was == seen:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
