"""From matching pairs to entities: connected components by star contraction, of few links on the driver."""

from __future__ import annotations

from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import settled

LOCAL = 100_000  # links up to which the driver contracts them: each round in Spark is some ten shuffles, however few they are


def smallest(links: Iterable[tuple]) -> dict:
    """The smallest node reachable from each node of the links."""
    top: dict = {}

    def root(x):
        top.setdefault(x, x)
        while top[x] != x:
            top[x] = x = top[top[x]]
        return x

    for a, b in links:
        low, high = sorted((root(a), root(b)))
        top[high] = low
    return {x: root(x) for x in top}


def components(links: DataFrame, rounds: int = 60, local: int = LOCAL) -> DataFrame:
    """(node, label) for every node with a link (a, b), a < b: label is the smallest node reachable.

    Up to `local` links are contracted on the driver, more in Spark; both answer alike.  There each round points every node's larger neighbours at the smallest, then each node's smaller neighbours; the number of
    rounds grows with the logarithm of a component's size.  Every round is checkpointed, so the lineage stays short.
    """
    edges = settled(links.select("a", "b").distinct())
    if edges.count() <= local:
        told = edges.toArrow()
        found = smallest(zip(*(told.column(c).to_pylist() for c in ("a", "b")), strict=True))
        kind = told.schema.field("a").type
        return links.sparkSession.createDataFrame(pa.table({"node": pa.array(list(found), kind), "label": pa.array(list(found.values()), kind)}))
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("m").alias("a"), "b").where("a < b").distinct()
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b").select(F.col("m"), F.explode(F.array("a", "b")).alias("x")).where("m < x")
        edges = settled(small.select(F.col("m").alias("a"), F.col("x").alias("b")).distinct())
        # Done when no node is both a centre and a leaf, and each leaf has one centre.
        chained = edges.join(edges.select(F.col("b").alias("a")).distinct(), "a", "left_semi").limit(1).count()
        if not chained and not edges.groupBy("b").count().where("count > 1").limit(1).count():
            break
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("b").alias("node"), F.col("a").alias("label")).union(edges.select(F.col("a").alias("node"), F.col("a").alias("label")).distinct())


def clusters(matches: DataFrame) -> DataFrame:
    """(rid, cluster) of every record in a match."""
    return components(matches.select(F.col("lid").alias("a"), F.col("rid").alias("b"))).select(F.col("node").alias("rid"), F.col("label").alias("cluster"))
