"""What the operations of this subpackage share."""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator, Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.storage import importable, materialize, n_shuffle


#: Bytes of a batch that goes to a Python worker, unless the session names another number.
BATCH = 4 << 20
_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"


def in_arrow(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``df.mapInArrow(run, schema)`` in batches of bounded bytes, with memory given back at the end of each task.

    Workers live on between tasks, so what one leaves behind would add to what the next stage needs. The bound is a
    setting of the session, read when the result is run; one that the session has chosen stays.
    """
    conf = df.sparkSession.conf
    if conf.get(_BYTES) == f"{64 << 20}b":  # as Spark has it
        conf.set(_BYTES, str(BATCH))

    @functools.wraps(run)
    def frugal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
                libc.malloc_trim(0)

    return df.mapInArrow(frugal, schema)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is worked out once, however often it is used."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return importable(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents")


def set_aside(docs: DataFrame, own: Sequence[str] = ("doc_id", "text", "n_chars")) -> tuple[DataFrame, list[Column]]:
    """``docs`` with all columns but ``own`` under names that no stage uses, and what gives them back in their order."""
    names = {c: c if c in own else f"_c{i}" for i, c in enumerate(docs.columns)}
    return docs.select(*[F.col(f"`{c}`").alias(n) for c, n in names.items()]), [F.col(n).alias(c) for c, n in names.items()]


def dense_rank_within(df: DataFrame, groups: Sequence[str], key: str, out: str, buckets: int | None = None, order: Sequence[str] = ()) -> DataFrame:
    """Number the rows of each group from 0 without gaps, in an order that ``key`` decides.

    A group may hold any share of the rows: they are dealt into hash buckets of ``key``, numbered there, and moved by
    the counts of the buckets before. The table of counts has groups x buckets rows and is summed per group.
    """
    from pyspark.sql import Window as W

    n = buckets or 4 * n_shuffle(df.sparkSession)
    cut = df.withColumn("_bucket", F.pmod(F.xxhash64(F.lit("slot"), F.col(key)), F.lit(n)))
    spot = W.partitionBy(*groups, "_bucket").orderBy(key, *order)
    counts = cut.groupBy(*groups, "_bucket").agg(F.count("*").alias("_n"))
    before = W.partitionBy(*groups).orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)
    offsets = counts.select(*[F.col(g).alias(f"_{g}") for g in groups], F.col("_bucket").alias("_b"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    same = F.col("_bucket") == F.col("_b")
    for g in groups:
        same = same & F.col(g).eqNullSafe(F.col(f"_{g}"))
    ranked = cut.withColumn("_rank", F.row_number().over(spot) - 1)
    return ranked.join(offsets, same, "left").withColumn(out, F.col("_rank") + F.col("_before")).drop("_bucket", "_b", "_rank", "_before", *[f"_{g}" for g in groups])


def row_keys(docs: DataFrame) -> DataFrame:
    """``docs`` with ``_row long``, which no two rows share.

    One row of each doc_id has the id as its key. Further rows that repeat an id and rows with a null id are numbered
    on above the largest id, so they count as later than all others. Only such rows are written; where there are none
    the table is handed through.
    """
    number = F.col("doc_id").cast("long")
    shared = docs.groupBy(number.alias("_id")).agg(F.count("*").alias("_n")).where("_n > 1 or _id is null")
    shared = materialize(shared.select("_id"), "shared-ids")
    if shared.isEmpty():
        return docs.withColumn("_row", number)
    top = docs.agg(F.max(number)).first()[0]
    alone = docs.join(shared, number == F.col("_id"), "left_anti").where(number.isNotNull()).withColumn("_row", number)
    several = docs.join(shared, number.eqNullSafe(F.col("_id")), "left_semi").withColumn("_at", F.monotonically_increasing_id())
    several = materialize(several, "shared-rows")
    first = several.where(number.isNotNull()).groupBy(number.alias("_id")).agg(F.min("_at").alias("_at")).select("_at")
    later = dense_rank_within(several.select("_at").join(first, "_at", "left_anti"), [], "_at", "_later")
    after = F.lit(-1 if top is None else top).cast("long") + 1 + F.col("_later")
    several = several.join(later, "_at", "left").withColumn("_row", F.coalesce(after, number))
    return alone.unionByName(several.select(*docs.columns, "_row"))
