"""Helpers shared by the training-data operators.

Every operator reads only the columns it names, so extra columns (also ones
whose names clash with the operators' own) are ignored.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: A word of the contracts: a run without ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Bytes of an Arrow batch on its way to a Python worker; a single row may be longer.
BATCH_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of one given table."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the cluster's checkpoint folder. Only a local session without one gets a temporary folder."""
    sc = spark.sparkContext
    path = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not path:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        path = tempfile.mkdtemp(prefix="langseg-")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(path)
    return path


def cut(df: DataFrame) -> DataFrame:
    """df, computed once and read back from the shared folder's checkpoint files."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str, **options) -> DataFrame:
    """df, written as a Parquet table in the shared folder and read back from there."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def schema_of(df: DataFrame, keep: Iterable[str], more: str) -> T.StructType:
    """The kept columns' fields followed by those of a DDL string."""
    return T.StructType([df.schema[c] for c in keep] + T._parse_datatype_string(more).fields)


def in_arrow(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: T.StructType | str) -> DataFrame:
    """df.mapInArrow(run, schema) with batches bounded by bytes, and memory given back when a task ends.

    Spark bounds a batch by its rows alone: ten thousand long texts would stand
    in the executor, in the worker and in Python objects at once.
    """
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(bounded, schema)


def map_texts(df: DataFrame, keep: list[str], text: str, more: str, rows: Callable[[str], Iterable[tuple]]) -> DataFrame:
    """For each row, the kept columns beside every tuple that rows(text) yields; null texts count as empty."""
    schema = schema_of(df, keep, more)
    n_more = len(schema) - len(keep)

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        target = None
        for batch in it:
            at: list[int] = []
            cols: list[list] = [[] for _ in range(n_more)]
            for i, x in enumerate(batch.column(len(keep))):
                for row in rows(x.as_py() or ""):
                    at.append(i)
                    for col, v in zip(cols, row):
                        col.append(v)
            if target is None:
                target = pa_types(schema)
            kept = [batch.column(k).take(pa.array(at, pa.int32())) for k in range(len(keep))]
            yield pa.RecordBatch.from_arrays(kept + [pa.array(c, t) for c, t in zip(cols, target[len(keep):])], names=schema.names)

    return in_arrow(df.select(*keep, F.col(text).cast("string").alias("__text")), batches, schema)


def pa_types(schema: T.StructType) -> list[pa.DataType]:
    from pyspark.sql.pandas.types import to_arrow_type

    return [to_arrow_type(f.dataType) for f in schema]


def crc_mod(doc_id: Column | str, n: int) -> Column:
    """crc32 of the id as text, modulo n."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string") if isinstance(doc_id, str) else doc_id.cast("string")), F.lit(n))


def connected_components(edges: DataFrame, u: str = "u", v: str = "v", most_rounds: int = 60) -> DataFrame:
    """(node, label) for every node of the edges; label is the smallest node that can be reached.

    Alternating large and small stars: each round halves the distances to the
    smallest node and never makes more edges than there were. Rounds are cut by
    checkpoints; it ends when a round changes nothing.
    """
    u, v = F.col(u), F.col(v)
    e = cut(edges.select(F.greatest(u, v).alias("u"), F.least(u, v).alias("v")).filter("u <> v").distinct())
    seen = None
    for _ in range(most_rounds):
        both = e.union(e.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("c"), F.least("u", "m").alias("m"))
        large = both.join(low, F.col("u") == F.col("c")).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("c"), "m")
        small = large.join(least, F.col("u") == F.col("c")).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = cut(small.union(least.select("c", "m")).select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.count_distinct("v")).first()
        if now == seen or now[0] == 0:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("label")).union(e.select("v", "v").distinct())
