"""Helpers that the training-data operators share: shared folder, held-out split, word blocks, Arrow maps."""

from __future__ import annotations

import gc
import re
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word of most contracts: what stands between space, tab, line feed, vertical tab, form feed, carriage return.
WORD_RE = r"[^\x20\x09-\x0D]+"
_BLANK = re.compile(rb"[\x20\x09-\x0d]")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share (`spark.checkpoint.dir`); an own one only in local mode and where none is set."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="ruletune-")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def settle(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def release(spark: SparkSession) -> None:
    """Let go of shuffle files and checkpoints that nothing refers to any more; else they stay until the driver happens to collect its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def fresh(name: str, *frames: DataFrame) -> str:
    """`name`, with underscores until no column of the frames has it, in any case."""
    taken = {c.lower() for df in frames for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def held_out(doc_id: str = "doc_id", folds: int = 5) -> Column:
    """True where crc32 of the id as text is divisible by `folds`; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % folds == 0


def unit_hash(seed: int, *cols: str) -> Column:
    """A number in [0, 1) that depends on the seed and the columns alone."""
    return F.pmod(F.xxhash64(F.lit(seed), *cols), F.lit(1 << 40)) / F.lit(float(1 << 40))


def word_blocks(data: bytes, block: int = 1 << 22) -> Iterator[list[bytes]]:
    """The blank-separated words of `data`, in lists of about `block` bytes, so that a huge text needs bounded memory."""
    start, end = 0, len(data)
    while start < end:
        stop = min(start + block, end)
        if stop < end:
            found = _BLANK.search(data, stop)
            stop = found.start() if found else end
        yield data[start:stop].split()
        start = stop


def small_batches(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """Batches of at most `rows` rows, so that what is made of them stays small; gives memory back when all have gone through."""
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)
    pa.default_memory_pool().release_unused()


def map_columns(df: DataFrame, columns: list[str], schema: str, make: Callable[[], Callable[..., list]], rows: int = 1024) -> DataFrame:
    """Arrow batches of `columns` through a function to batches of `schema`.

    `make` runs once in each task and returns the function; that gets the columns as Arrow arrays and returns one
    array or list for each output column.  A call has at most `rows` rows.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    out = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in small_batches(batches, rows):
            if batch.num_rows:
                made = work(*batch.columns)
                yield pa.RecordBatch.from_arrays([x.cast(f.type) if isinstance(x, pa.Array) else pa.array(x, f.type) for x, f in zip(made, out, strict=True)], schema=out)

    return df.select(*columns).mapInArrow(run, schema)


def as_bytes(texts: pa.Array) -> list[bytes | None]:
    """UTF-8 bytes of a text column, without decoding."""
    return texts.cast(pa.large_binary() if pa.types.is_large_string(texts.type) else pa.binary()).to_pylist()
