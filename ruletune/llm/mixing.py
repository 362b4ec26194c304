"""Mixing sources to target weights, in DataFrame operations alone.

Words are summed for each source; sources, in code-point order with null last, weigh 5, 2, 1, repeating, and share `share` times all
words; a target stops at `cap` times its source's words and the excess is shared again by weight (water filling, in closed form
over the sources sorted by how soon they are full).  A document is emitted floor(rate) times, and once more if a number drawn from a hash
of seed and id lies below the fraction.

Null text: size 0.  Null source: a source of its own, the last.  Null id: hashed as the empty text.  Repeated rows of one id share
its draw.  A source without words has target 0.  No rows: no rows.  Columns with any other names pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import WORD_RE, fresh, settle

#: Up to FEW sources are sorted in one task and sent to the documents (a name and two numbers each).
WEIGHTS, SHARE, CAP, SEED, SALTS, FEW = (5, 2, 1), 1.5, 2, 7, 16, 100_000


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD_RE)), F.lit(0)).cast("long")


def _numbered(rows: DataFrame, order: list[Column], name: str, sums: dict[str, str], few: bool) -> DataFrame:
    """`rows` with their place in an order, from 0, and for each of `sums` (new name: column) its sum over the rows before.

    A `few` rows are sorted in one task.  More are dealt in ranges: each part counts and sums by itself, and the totals of the parts before it, one row
    a part, travel to it.
    """
    what = {name: F.lit(1)} | {k: F.col(v) for k, v in sums.items()}
    if few:
        before = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        return rows.select("*", *(F.coalesce(F.sum(c).over(before), F.lit(0)).alias(k) for k, c in what.items()))
    parted = settle(rows.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    totals = parted.groupBy("_part").agg(*(F.sum(c).alias(f"_{k}") for k, c in what.items()))
    ahead = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("_part", *(F.coalesce(F.sum(f"_{k}").over(ahead), F.lit(0)).alias(f"_{k}") for k in what))
    inside = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    found = parted.join(F.broadcast(totals), "_part").select(*rows.columns, "_part", *(f"_{k}" for k in what), *(F.coalesce(F.sum(c).over(inside), F.lit(0)).alias(k) for k, c in what.items()))
    return found.select(*rows.columns, *((F.col(k) + F.col(f"_{k}")).alias(k) for k in what))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, cap: int = CAP, few: int = FEW) -> DataFrame:
    """(source, source_size, target) from rows of (source, size)."""
    per = settle(sizes.groupBy("source").agg(F.sum("size").alias("source_size")))
    n, total = per.agg(F.count("*"), F.sum("source_size")).first()
    small = n <= few
    placed = _numbered(per, [F.col("source").asc_nulls_last()], "place", {}, small)
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("place") % len(weights) + 1).cast("int"))
    told = placed.withColumn("weight", weight).withColumn("fill", F.lit(1.0) * cap * F.col("source_size") / F.col("weight"))
    told = _numbered(told, [F.col("fill").asc(), F.col("place").asc()], "turn", {"size_before": "source_size", "weight_before": "weight"}, small)
    told = settle(told)
    heavy = told.agg(F.sum("weight")).first()[0]
    level = (F.lit(float(share * (total or 0))) - cap * F.col("size_before")) / (F.lit(heavy or 0) - F.col("weight_before"))
    told = told.withColumn("level", level).withColumn("full", F.col("source_size") * F.lit(float(cap)) / F.col("weight") <= F.col("level"))
    first = told.where(~F.col("full")).agg(F.min(F.struct("turn", "level"))["level"].alias("x")).first()["x"]
    target = F.when(F.col("full"), F.col("source_size") * F.lit(float(cap))).otherwise(F.col("weight") * F.lit(first).cast("double"))
    return told.select("source", "source_size", target.alias("target"))


def draw(seed: int, doc_id: str = "doc_id") -> Column:
    """A number in [0, 1) from the MD5 digest of seed and id: 52 bits of it."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(doc_id).cast("string"), F.lit(""))).cast("binary"))
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def _copies(seed: int) -> Column:
    rate = F.coalesce(F.col("target") / F.col("source_size"), F.lit(0.0))
    return (F.floor(rate) + (draw(seed) < rate - F.floor(rate)).cast("long")).cast("long")


def _attach(rows: DataFrame, targets: DataFrame, few: int = FEW) -> DataFrame:
    """Targets beside each row.  Up to `few` targets travel and the rows stay; beyond that both are dealt by source, a hot one over SALTS keys."""
    own, pick, salt = (fresh(x, rows) for x in ("_source", "_pick", "_salt"))
    if targets.count() <= few:
        return rows.join(F.broadcast(targets.withColumnRenamed("source", own)), F.col("source").eqNullSafe(F.col(own))).drop(own)
    spread = targets.select(F.col("source").alias(own), "source_size", "target", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias(salt))
    salted = rows.withColumn(pick, F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    return salted.join(spread, F.col("source").eqNullSafe(F.col(own)) & (F.col(pick) == F.col(salt))).drop(own, salt, pick)


def plan(docs: DataFrame, seed: int = SEED, few: int = FEW) -> DataFrame:
    """(doc_id, size, source_size, target, taken, source, copies) for every row of `docs` (doc_id, text, source)."""
    rows = settle(docs.select("doc_id", "source", word_count().alias("size")))
    mixed = _attach(rows, settle(source_targets(rows, few=few)), few).withColumn("copies", _copies(seed))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "source", "copies")


def mix(docs: DataFrame, seed: int = SEED, few: int = FEW) -> DataFrame:
    """The mix itself: rows of `docs` with its columns, each as often as `plan` says."""
    targets = settle(source_targets(docs.select("source", word_count().alias("size")), few=few))
    body = docs.select("doc_id", "source", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"))
    taken = _attach(body, targets, few).withColumn("_copies", _copies(seed)).where("_copies > 0")
    return taken.select(F.explode(F.expr("array_repeat(_row, cast(_copies AS int))")).alias("_row")).select("_row.*")
