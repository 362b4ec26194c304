"""Table operators around the methods: pairs by neighbourhood, as-of and band joins, audits, top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(points: DataFrame, at: str, marks: DataFrame, mark: str, by: list[str], name: str, inclusive: bool = True) -> DataFrame:
    """`points` with the largest `mark` at or below `at` among the marks of the same group, or null: one union and one window, no range join."""
    fields = points.columns
    left = points.select(*by, F.col(at).alias("_at"), F.lit(1 if inclusive else 0).alias("_side"), F.lit(None).cast("double").alias("_mark"), F.struct(*fields).alias("_row"))
    right = marks.select(*by, F.col(mark).alias("_at"), F.lit(0 if inclusive else 1).alias("_side"), F.col(mark).cast("double").alias("_mark"), F.lit(None).cast(left.schema["_row"].dataType).alias("_row"))
    window = Window.partitionBy(*by).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return left.unionByName(right).withColumn(name, F.last("_mark", ignorenulls=True).over(window)).where("_row IS NOT NULL").select("_row.*", name)


def neighbour_pairs(df: DataFrame, block: list[Column], k: int, seed: str, key: str = "rid", buckets: int = 64) -> DataFrame:
    """(lid, rid): each record with the k after it in its block, in the order of a digest; linear in the records.

    A block is dealt over `buckets` digest buckets, so a block with a third of all records is many window groups.
    """
    digest = F.md5(F.concat_ws("|", F.col(key).cast("string"), F.lit(seed)).cast("binary"))
    rows = df.select(F.col(key).alias("k"), *(b.alias(f"b{i}") for i, b in enumerate(block)), digest.alias("d"))
    rows = rows.withColumn("bucket", F.conv(F.substring("d", 1, 4), 16, 10).cast("int") % buckets)
    window = Window.partitionBy(*(f"b{i}" for i in range(len(block))), "bucket").orderBy("d", "k")
    after = rows.select("k", F.array(*(F.lead("k", i).over(window) for i in range(1, k + 1))).alias("after"))
    found = after.select("k", F.explode("after").alias("o")).where("o IS NOT NULL AND o <> k")
    return found.select(F.least("k", "o").alias("lid"), F.greatest("k", "o").alias("rid")).distinct()


def band_join(a: DataFrame, b: DataFrame, col: str, width: float) -> DataFrame:
    """Rows (a_id, b_id, a_<col>, b_<col>) whose values differ by at most `width`: bins of that width, each value with its neighbours."""
    left = a.select(F.col("id").alias("a_id"), F.col(col).alias(f"a_{col}"), F.floor(F.col(col) / F.lit(width)).alias("bin"))
    right = b.select(F.col("id").alias("b_id"), F.col(col).alias(f"b_{col}"), F.floor(F.col(col) / F.lit(width)).alias("home"))
    right = right.withColumn("bin", F.explode(F.array(F.col("home") - 1, F.col("home"), F.col("home") + 1))).drop("home")
    return left.join(right, "bin").where(F.abs(F.col(f"a_{col}") - F.col(f"b_{col}")) <= F.lit(width)).drop("bin")


def within_interval(a: DataFrame, b: DataFrame, ts: str, seconds: int, by: list[str]) -> DataFrame:
    """(a_id, b_id, by...) of the same group at most `seconds` apart: time bins and an equi join."""
    bin_of = lambda c: F.floor(F.unix_timestamp(c) / F.lit(seconds))
    left = a.select(F.col("id").alias("a_id"), F.col(ts).alias("a_ts"), *by, bin_of(F.col(ts)).alias("bin"))
    right = b.select(F.col("id").alias("b_id"), F.col(ts).alias("b_ts"), *by, F.explode(F.sequence(bin_of(F.col(ts)) - 1, bin_of(F.col(ts)) + 1)).alias("bin"))
    near = F.abs(F.unix_micros("a_ts") - F.unix_micros("b_ts")) <= F.lit(seconds * 1_000_000)
    return left.join(right, [*by, "bin"]).where(near).drop("bin")


def audit(truth: DataFrame, found: DataFrame) -> DataFrame:
    """(lid, rid, verdict) with verdict tp, fp or fn, by a full outer join of true and found pairs."""
    t, f = truth.select("lid", "rid", F.lit(True).alias("is_true")), found.select("lid", "rid", F.lit(True).alias("is_found"))
    verdict = F.when(F.col("is_true") & F.col("is_found"), "tp").when(F.col("is_found"), "fp").otherwise("fn")
    return t.join(f, ["lid", "rid"], "full_outer").select("lid", "rid", verdict.alias("verdict"))


def error_breakdown(audited: DataFrame, dims: list[str], how: str = "cube") -> DataFrame:
    """Counts of verdicts over dimensions: `cube`, `rollup` or `sets` (each dimension alone, and the total)."""
    counts = [F.count_if(F.col("verdict") == v).alias(v) for v in ("tp", "fp", "fn")]
    if how == "sets":
        return audited.groupingSets([[d] for d in dims] + [[]], *dims).agg(F.grouping_id().alias("grouped"), *counts)
    grouped = audited.cube(*dims) if how == "cube" else audited.rollup(*dims)
    return grouped.agg(F.grouping_id().alias("grouped"), *counts)


def covered(examples: DataFrame, matches: DataFrame) -> DataFrame:
    return examples.join(matches.select("lid", "rid"), ["lid", "rid"], "left_semi")


def uncovered(examples: DataFrame, matches: DataFrame) -> DataFrame:
    return examples.join(matches.select("lid", "rid"), ["lid", "rid"], "left_anti")


def unmatched(df: DataFrame, matches: DataFrame) -> DataFrame:
    """Records in no match."""
    used = matches.select(F.explode(F.array("lid", "rid")).alias("rid")).distinct()
    return df.join(used, "rid", "left_anti")


def hardest_negatives(scores: DataFrame, score: str, k: int) -> DataFrame:
    """The k negatives with the highest score (ties by ids): a top-k heap in each task."""
    return scores.where(~F.col("label") & F.col(score).isNotNull()).orderBy(F.desc(score), "lid", "rid").limit(k).select("lid", "rid", F.col(score).alias("score"))


def nearest_k(df: DataFrame, group: str, value: str, k: int) -> DataFrame:
    """The k largest values of each group (ties by id)."""
    window = Window.partitionBy(group).orderBy(F.desc(value), "id")
    return df.withColumn("rank", F.row_number().over(window)).where(F.col("rank") <= k)


def agreed_pairs(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("lid", "rid").intersect(b.select("lid", "rid"))


def lost_pairs(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of a that b lacks."""
    return a.select("lid", "rid").exceptAll(b.select("lid", "rid"))


def same_or_both_null(a: Column, b: Column) -> Column:
    return a.eqNullSafe(b)


def normalise(df: DataFrame, cols: list[str], lower: bool = True, strip: bool = True) -> DataFrame:
    """Lower case, trimmed, runs of blanks as one."""
    made = {}
    for c in cols:
        x = F.col(c)
        x = F.lower(x) if lower else x
        made[c] = F.trim(F.regexp_replace(x, r"\s+", " ")) if strip else x
    return df.withColumns(made)
