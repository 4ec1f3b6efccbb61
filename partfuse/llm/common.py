"""Helpers that several operators share."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

BUCKET_SPACE = 1_000_000
#: A setting of the session (not of its start): a query's shuffle files are removed when it ends.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession, purpose: str) -> str:
    """A fresh folder under ``spark.checkpoint.dir``, which driver and executors share; where it is unset, a local one if all tasks run here.

    A cluster without that setting has no folder that all its machines see, so that is an error.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        import tempfile

        root = "file://" + tempfile.mkdtemp(prefix="partfuse-")
    return f"{root.rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


@contextmanager
def _without_shuffle_files(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of a write go as it ends: the table stands for them."""
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEANUP, before)


def materialise(df: DataFrame, purpose: str, partition_by: str | None = None) -> DataFrame:
    """Writes a table to the shared folder and reads it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = shared_folder(spark, purpose)
    with _without_shuffle_files(spark):
        (df.write.partitionBy(partition_by) if partition_by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def materialise_bucketed(df: DataFrame, purpose: str, key: str) -> DataFrame:
    """Like materialise, dealt into files by a key, so that later joins and groups on it need no shuffle of this side."""
    spark = df.sparkSession
    path = shared_folder(spark, purpose)
    name = "partfuse_" + uuid.uuid4().hex
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    with _without_shuffle_files(spark):
        df.write.bucketBy(buckets, key).option("path", path).format("parquet").saveAsTable(name)
    out = spark.table(name)
    out.schema  # noqa: B018  resolved while the name exists; the files stay
    spark.sql(f"DROP TABLE {name}")
    return out


def delete_folder(spark: SparkSession, path: str) -> None:
    """Removes an intermediate folder with Hadoop's file system, whatever store it is in."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).delete(hadoop, True)


def drop_table(df: DataFrame) -> None:
    """Removes the folder of a materialised table that nothing reads any more."""
    files = df.inputFiles()
    if files:
        delete_folder(df.sparkSession, files[0].rsplit("/", 1)[0])


def fold(column: Column, n: int) -> Column:
    """crc32 of an id as text, modulo n (null ids fall in fold 0)."""
    return F.coalesce(F.crc32(column.cast("string")) % n, F.lit(0))


def fresh(taken: list[str], *names: str) -> list[str]:
    """The names, each with as many leading underscores as keep it apart from the taken columns."""
    lower, out = {c.lower() for c in taken}, []
    for name in names:
        while name.lower() in lower:
            name = "_" + name
        out.append(name)
    return out


def bounded_sample(df: DataFrame, id_col: str, bound: int) -> DataFrame:
    """``bound`` rows, those with the least hash of the id (then of the row), and so alike in every run; all rows where there are no more.

    A share of the hash space that should hold half as many again is looked at first; where it holds too few (an id repeats very often),
    all rows are, so the sample has min(bound, rows) rows whatever the ids are.
    """
    n = df.count()
    if n <= bound:
        return df
    key = F.xxhash64(F.col(id_col).cast("string"), F.lit("sample"))
    share = int(BUCKET_SPACE * min(1.0, 1.5 * bound / n)) + 1
    near = df.filter(F.pmod(key, F.lit(BUCKET_SPACE)) < share)
    if near.count() < bound:
        near = df
    in_reach = F.pmod(key, F.lit(BUCKET_SPACE))
    return near.orderBy(in_reach, key, F.xxhash64(*(F.col(c).cast("string") for c in df.columns))).limit(bound)


def map_texts(df: DataFrame, text_col: str, keep: list[str], added: str, fn: Callable[[pa.Array], dict[str, np.ndarray]]) -> DataFrame:
    """Runs fn over the text column batch by batch and puts its arrays beside the kept columns."""
    from pyspark.sql.types import StructType

    extra = StructType.fromDDL(added)
    schema = StructType([*(df.schema[c] for c in keep), *extra.fields])
    names = [f.name for f in extra.fields]
    source = df.select(*keep, F.col(text_col).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                out = fn(b.column(len(keep)))
                arrays = [x if isinstance(x, pa.Array) else pa.array(x) for x in (out[n] for n in names)]
                yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(len(keep))), *arrays], names=[*keep, *names])

    return source.mapInArrow(run, schema)


def filter_texts(df: DataFrame, text_col: str, fn: Callable[[pa.Array], np.ndarray]) -> DataFrame:
    """Keeps the rows for which fn gives True, with all their columns as they are."""
    at = df.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                yield b.filter(pa.array(fn(b.column(at)), pa.bool_()))

    return df.mapInArrow(run, df.schema)


def by_block(text: pa.Array, make, **kwargs) -> dict[str, np.ndarray]:
    """Calls make(block) -> dict of arrays, a value for each document, and joins the blocks' arrays."""
    from .textkernel import blocks

    parts = [make(b) for b in blocks(text, **kwargs)]
    return {k: np.concatenate([p[k] for p in parts]) for k in parts[0]}


def per_doc_sum(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of consecutive runs of an integer array; offsets has one entry more than there are runs."""
    total = np.zeros(len(values) + 1, dtype=np.int64)
    np.cumsum(values, out=total[1:], dtype=np.int64)
    return total[offsets[1:]] - total[offsets[:-1]]
