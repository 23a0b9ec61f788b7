"""Shards of near-equal bytes by a k-d tree over metadata.

The tree splits the widest metadata dimension of a node at its weighted median, weights being bytes, until leaves
reach the target. A median is found by histograms: one aggregation counts the bytes of a thousand bins for all nodes
of a level at once, and the bin that holds the median is divided again. Only these histograms come to the driver; their
size depends on the number of shards. Rows with equal values are told apart by a hash of the key, so a value that a
third of all rows share is split like any other.
"""

from __future__ import annotations

import math
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import dense_rank_within, documents
from exemplar.storage import materialize

SHARDS, BINS = 8, 1024
#: A median is exact up to this share of a node's bytes, or one document.
EXACT = 2e-5


class Split(NamedTuple):
    """Rows of ``node`` with ``(dimension, tie)`` below ``(value, tie)`` go to the left child."""

    node: int
    dimension: str
    value: float
    tie: float

    def left(self) -> Column:
        x = F.col(self.dimension)
        return (x < self.value) | ((x == self.value) & (F.col("_tie") < self.tie))


def _per_node(values: dict[int, Column], default: Column) -> Column:
    out: Column | None = None
    for node, v in values.items():
        test = F.col("_node") == node
        out = F.when(test, v) if out is None else out.when(test, v)
    return default if out is None else out.otherwise(default)


def _medians(rows: DataFrame, want: dict[int, tuple[str, float]]) -> list[Split]:
    """For each node, the place on its dimension with the wanted bytes below it."""
    state = {n: {"dim": d, "axis": d, "lo": 0.0, "hi": 1.0, "left": w, "done": None, "value": None} for n, (d, w) in want.items()}
    total = dict(rows.where(F.col("_node").isin(list(want))).groupBy("_node").agg(F.sum("size")).collect())
    for _ in range(40):
        going = {n: s for n, s in state.items() if s["done"] is None}
        if not going:
            break
        x = _per_node({n: F.col(s["axis"]) for n, s in going.items()}, F.lit(None).cast("double"))
        inside = F.lit(True)
        lo = _per_node({n: F.lit(s["lo"]) for n, s in going.items()}, F.lit(0.0))
        hi = _per_node({n: F.lit(s["hi"]) for n, s in going.items()}, F.lit(1.0))
        fixed = {n: F.col(s["dim"]) == F.lit(s["value"]) for n, s in going.items() if s["value"] is not None}
        if fixed:
            inside = _per_node(fixed, F.lit(True))
        bins = F.least(F.floor((F.col("_x") - lo) / (hi - lo) * BINS), F.lit(BINS - 1)).cast("int")
        here = rows.where(F.col("_node").isin(list(going))).withColumn("_x", x).where(inside & (F.col("_x") >= lo) & (F.col("_x") <= hi))
        found = here.groupBy("_node", bins.alias("bin")).agg(F.sum("size").alias("w"), F.min("_x").alias("a"), F.max("_x").alias("b")).collect()
        for n, s in going.items():
            below, picked = 0.0, None
            for r in sorted((r for r in found if r["_node"] == n), key=lambda r: r["bin"]):
                if below + r["w"] >= s["left"]:
                    picked = r
                    break
                below += r["w"]
                last = r
            if picked is None:  # all bytes lie below: the split is after the last row
                picked, below = last, below - last["w"]
            s["left"] -= below
            a, b = picked["a"], picked["b"]
            if picked["w"] <= EXACT * total[n] or (a == b and s["axis"] == "_tie"):
                # Before or after the bin, whichever is nearer.
                cut = a if s["left"] <= picked["w"] / 2 else math.nextafter(b, 2.0)
                s["done"] = Split(n, s["dim"], cut, 0.0) if s["value"] is None else Split(n, s["dim"], s["value"], cut)
            elif a == b:
                s["value"], s["axis"], s["lo"], s["hi"] = a, "_tie", 0.0, 1.0
            else:
                s["lo"], s["hi"] = a, b
    return [s["done"] for s in state.values()]


def kd_split(rows: DataFrame, dimensions: list[str], leaves: int) -> DataFrame:
    """``rows(size, _tie, dimensions in 0..1)`` with ``shard`` from 0 to ``leaves`` - 1."""
    rows = rows.withColumn("_node", F.lit(0))
    share = {0: (0, leaves)}  # first shard and number of shards of each node
    while any(k > 1 for _, k in share.values()):
        open_ = [n for n, (_, k) in share.items() if k > 1]
        spans = rows.where(F.col("_node").isin(open_)).groupBy("_node").agg(F.sum("size").alias("w"), *[(F.max(d) - F.min(d)).alias(d) for d in dimensions]).collect()
        want = {r["_node"]: (max(dimensions, key=lambda d: r[d]), r["w"] * (share[r["_node"]][1] // 2) / share[r["_node"]][1]) for r in spans}
        if not want:
            break
        child, grown, at = {}, {}, max(share) + 1
        for s in _medians(rows, want):
            first, k = share.pop(s.node)
            grown[at], grown[at + 1] = (first, k // 2), (first + k // 2, k - k // 2)
            child[s.node] = F.when(s.left(), at).otherwise(at + 1)
            at += 2
        for n in [n for n, (_, k) in share.items() if k > 1]:
            del share[n]  # no row
        share |= grown
        rows = rows.withColumn("_node", _per_node(child, F.col("_node")))
    return rows.withColumn("shard", _per_node({n: F.lit(first) for n, (first, _) in share.items()}, F.lit(0)).cast("int")).drop("_node")


def shard(docs: DataFrame, shards: int | None = SHARDS, target_bytes: int | None = None) -> DataFrame:
    """``(doc_id, size, text_crc32, law, shard, slot, grown_shard)``; the law is ``bytes``.

    Dimensions are the order of ids, the logarithm of the size, and keyed places of source and language; null metadata
    counts as empty. Equal texts are rows like any others, so a group of copies is split wherever a median falls in it.
    With ``target_bytes`` the number of leaves follows from the total. Null texts have size 1. An
    empty table gives an empty result; a repeated row takes a slot of its own. A shard differs from its share by one
    document at a median or two hundred-thousandths of a node.
    """
    text = F.col("text").cast("string")
    have = set(docs.columns)
    label = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("")) if c in have else F.lit("")
    unit = lambda *c: F.pmod(F.xxhash64(*c), F.lit(2**52)) / F.lit(float(2**52))
    meta = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        unit(F.lit("source"), label("source")).alias("_source"),
        (unit(F.lit("lang"), label("lang")) * 0.5).alias("_lang"),
    )
    meta = meta.withColumn("_tie", unit(F.lit("tie"), F.col("doc_id"), F.col("text_crc32"))).withColumn("_log", F.least(F.log2("size") / 40, F.lit(1.0)))
    meta = materialize(meta, "metadata")
    lo, hi, total = meta.agg(F.min("doc_id"), F.max("doc_id"), F.sum("size")).first()
    reach = float(max(1, (hi or 0) - (lo or 0)))
    rows = meta.withColumn("_order", F.coalesce((F.col("doc_id") - F.lit(lo or 0)) / F.lit(reach), F.lit(0.0)))
    leaves = shards if target_bytes is None else max(1, -(-(total or 0) // target_bytes))
    out = kd_split(rows, ["_order", "_source", "_lang", "_log"], leaves)
    out = out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard")
    ranked = dense_rank_within(out, ["shard"], "doc_id", "slot", order=["text_crc32"])
    return ranked.select("doc_id", "size", "text_crc32", "law", "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op8_kd_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(documents(spark, sf_dir))
