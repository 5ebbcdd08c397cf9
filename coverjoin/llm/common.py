"""What the training-data operators share: input, stages in the shared folder, byte-bounded Arrow batches."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A key list of at most this many rows (8 bytes each) may be broadcast; beyond it the join shuffles.
BROADCAST_ROWS = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_text(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that operators use, under fixed names, so extra columns can't clash."""
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def spare(name: str, df: DataFrame) -> str:
    """A column name that the table doesn't have, whatever its case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where the session names none and runs on one machine."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not at:
        if (not spark.sparkContext.master.startswith("local") or "cluster" in spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        at = "file:///tmp/checkpoints"
        spark.sparkContext.setCheckpointDir(at)
    return at


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write a table to the shared folder and read it: cuts lineage and survives a lost executor."""
    spark = df.sparkSession
    at = f"{shared_dir(spark)}/coverjoin-{name}-{uuid.uuid4().hex}"
    df.write.parquet(at)
    out = spark.read.schema(df.schema).parquet(at)
    if _OPEN:
        _OPEN[-1].append((out, at))
    return out


#: Tables staged inside each open ``dropping`` block.
_OPEN: list[list[tuple[DataFrame, str]]] = []


@contextmanager
def dropping() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """A block whose staged tables go at its end, but for those that are handed to what it yields; if it fails, all go."""
    own: list[tuple[DataFrame, str]] = []
    spared: list[DataFrame] = []

    def keep(df: DataFrame) -> DataFrame:
        spared.append(df)
        return df

    _OPEN.append(own)
    try:
        yield keep
    except BaseException:
        spared.clear()
        raise
    finally:
        _OPEN.pop()
        for df, at in own:
            if any(df is x for x in spared):
                if _OPEN:
                    _OPEN[-1].append((df, at))
            else:
                _remove(df.sparkSession, at)


def tidy(spark: SparkSession) -> None:
    """Let shuffle files of steps that are done go now: Spark removes them when the driver's garbage is collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def _remove(spark: SparkSession, at: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def drop_stage(df: DataFrame) -> None:
    """Remove a staged table that nothing reads any more."""
    for f in df.inputFiles()[:1]:
        _remove(df.sparkSession, f.rpartition("/")[0])


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Fewer rows in an Arrow batch, for tables whose texts are long."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key, "10000")) <= rows:
        spark.conf.set(key, str(rows))


def sliced(batches: Iterator[pa.RecordBatch], limit: int, text_col: str = "text", gather: bool = True) -> Iterator[list[pa.RecordBatch]]:
    """Groups of batches of about limit bytes of text; a single longer text stands alone."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        at, n = 0, batch.num_rows
        if not n:
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(text_col)), 0).to_numpy(zero_copy_only=False)
        while at < n:
            end = at
            while end < n and (size == 0 or size + lengths[end] <= limit):
                size += int(lengths[end])
                end += 1
            if end > at:
                held.append(batch.slice(at, end - at))
            at = end
            if at < n or size >= limit:
                yield held
                held, size = [], 0
        if held and not gather:
            yield held
            held, size = [], 0
    if held:
        yield held


def semi(df: DataFrame, keys: DataFrame, n_keys: int, on: str = "doc_id") -> DataFrame:
    """Rows of df whose key is in keys: by broadcast while the counted keys stay under the bound, else shuffled."""
    return df.join(F.broadcast(keys) if n_keys <= BROADCAST_ROWS else keys.hint("merge"), on, "left_semi")


import pyarrow.compute  # noqa: E402,F401  (used through pa.compute)
