"""Matching and its surroundings on streams; replays with `availableNow` give the batch answers."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scoring import score_column
from ..plans.objective import Objective
from ..plans.rules import RuleSet, score_name
from ..sources.tables import checkpoint_folder


def replay(df: DataFrame, order: list[str], files: int = 4, name: str = "in") -> DataFrame:
    """`df` written as files in time order, and read back as a stream of one file at a time.

    Rows are ranged over `files` partitions by `order`, so file k holds earlier rows than file k + 1.
    """
    spark = df.sparkSession
    path = f"{checkpoint_folder(spark)}/replay-{name}-{uuid.uuid4().hex}"
    parts = df.repartitionByRange(files, *order).sortWithinPartitions(*order)
    parts.write.parquet(path)
    _in_name_order(spark, path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _in_name_order(spark: SparkSession, path: str) -> None:
    """Give the files of a folder modification times in the order of their names, which is what a file stream goes by."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    files = sorted((s for s in fs.listStatus(folder) if s.getPath().getName().startswith("part-")), key=lambda s: s.getPath().getName())
    first = max((s.getModificationTime() for s in files), default=0) - 2000 * len(files)
    for i, s in enumerate(files):
        fs.setTimes(s.getPath(), first + 2000 * i, -1)


def read_stream_dir(spark: SparkSession, path: str, schema: str, files: int = 16) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there, into Parquet, and give the result as a batch frame."""
    spark = stream.sparkSession
    base = f"{checkpoint_folder(spark)}/drain-{uuid.uuid4().hex}"
    if mode == "append":
        stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/at").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    last: dict[str, str] = {}

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out-{number}")
        last["path"] = f"{base}/out-{number}"

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/at").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(last["path"]) if last else spark.createDataFrame([], stream.schema)


def write_matches(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Matches as Parquet, each batch exactly once."""
    stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()


def match_stream(stream: DataFrame, reference: DataFrame, rules: RuleSet) -> DataFrame:
    """(lid, rid) of arriving records (lid) and reference records (rid) that match: a stream-static join on the exact attributes, then scores.

    Every rule needs an exact test.
    """
    from ..operators.execute import plan_rule

    out = None
    for i, rule in enumerate(rules.rules):
        task, one = plan_rule(i, rule, "equi"), RuleSet((rule,))
        keys = [f"x{j}" for j in range(len(task.exact))]
        left = _side(stream, one, task.exact, keys, "l")
        right = _side(reference, one, task.exact, keys, "r")
        joined = left.join(right, keys).withColumns({score_name(a, fn): score_column(a, fn) for a, fn in one.scores}).where(one.predicate()).where("lid <> rid")
        pairs = joined.select("lid", "rid", F.lit(i).alias("rule"))
        out = pairs if out is None else out.union(pairs)
    return out


def _side(df: DataFrame, rules: RuleSet, attrs: tuple[str, ...], keys: list[str], prefix: str) -> DataFrame:
    from ..functions.similarity import FORMS, similarity

    needed = list(dict.fromkeys((a, similarity(fn).form) for a, fn in rules.scores))
    return df.select(F.col("rid").alias(f"{prefix}id"), *(F.col(a).alias(k) for a, k in zip(attrs, keys, strict=True)), *(FORMS[form](F.col(a)).alias(f"{prefix}__{a}__{form}") for a, form in needed))


def dedup_stream(stream: DataFrame, keys: list[str], ts: str = "ts", within: str = "10 minutes") -> DataFrame:
    """The first row of equal keys within the watermark's reach."""
    return stream.withWatermark(ts, within).dropDuplicatesWithinWatermark(keys)


def interval_pairs(left: DataFrame, right: DataFrame, by: str, within: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """(a_id, b_id) of rows of one group at most `within` apart, a before b by id: a stream-stream join with bounded state."""
    a = left.withWatermark(ts, within).select(F.col("event_id").alias("a_id"), F.col(by).alias("a_by"), F.col(ts).alias("a_ts"), F.col("value").alias("a_value"))
    b = right.withWatermark(ts, within).select(F.col("event_id").alias("b_id"), F.col(by).alias("b_by"), F.col(ts).alias("b_ts"), F.col("value").alias("b_value"))
    near = F.expr(f"a_by = b_by AND b_ts >= a_ts - INTERVAL {within} AND b_ts <= a_ts + INTERVAL {within} AND a_id < b_id")
    return a.join(b, near, "inner")


def window_counts(stream: DataFrame, kind: str, ts: str = "ts", size: str = "1 hour", slide: str = "30 minutes", gap: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Rows and largest value in tumbling, sliding or session windows (sessions by user)."""
    marked = stream.withWatermark(ts, late)
    if kind == "session":
        grouped = marked.groupBy(F.session_window(ts, gap).alias("w"), "user_id")
    else:
        grouped = marked.groupBy(F.window(ts, size).alias("w") if kind == "tumbling" else F.window(ts, size, slide).alias("w"), "event_type")
    return grouped.agg(F.count("*").alias("n"), F.max("value").alias("top"))


def late_counts(stream: DataFrame, ts: str = "ts", late: str = "10 minutes") -> tuple[DataFrame, Callable[[], int]]:
    """A stream of hourly counts, and a function that tells how many rows came too late, once it has run."""
    counted = stream.withWatermark(ts, late).groupBy(F.window(ts, "1 hour").alias("w")).agg(F.count("*").alias("n"))
    progress: dict[str, int] = {"dropped": 0}

    def total() -> int:
        base = f"{checkpoint_folder(stream.sparkSession)}/late-{uuid.uuid4().hex}"
        query = counted.writeStream.format("noop").option("checkpointLocation", base).outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
        progress["dropped"] = sum(o.numRowsDroppedByWatermark for p in query.recentProgress for o in p.stateOperators)
        return progress["dropped"]

    return counted, total


def drift_monitor(feedback: DataFrame, objective: Objective, report: Callable[[int, float], None], ts: str = "ts", size: str = "1 day") -> DataFrame:
    """Labelled feedback (ts, won, label) by window; each batch's objective goes to `report` (batch, value)."""

    def judge(batch: DataFrame, number: int) -> None:
        row = batch.agg(F.count_if(F.col("won") & F.col("label")), F.count_if(F.col("won") & ~F.col("label")), F.count_if("label"), F.count_if(~F.col("label"))).first()
        report(number, float(objective(*row)))

    base = f"{checkpoint_folder(feedback.sparkSession)}/drift-{uuid.uuid4().hex}"
    feedback.writeStream.foreachBatch(judge).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
    return feedback.withWatermark(ts, size).groupBy(F.window(ts, size).alias("w")).agg(F.count_if("won").alias("won"), F.count_if(F.col("won") & F.col("label")).alias("right"))
