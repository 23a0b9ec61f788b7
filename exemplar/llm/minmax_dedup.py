"""Near-duplicate documents by min-max hashing.

Every document becomes a set of hashed five-word shingles. Each of ``permutations`` keyed orders of the shingles gives
two signature values, the smallest and the largest shingle, so half as many orders are evaluated as with minima only.
Groups of ``rows`` values are the bands; documents that agree on a band are candidates. Candidates are confirmed on
their full sets, and components are the classes of confirmed links.

No bucket emits all its pairs. Documents with equal sets are one class from the start. Each bucket links its members
to its smallest one. Members that this leaves in different components get ``FINE`` bands, each of more rows, and those
that share one of these too are compared across components. Documents with only a passage in common share many coarse
buckets and hardly a fine one, so what is compared grows with the links and not with the square of a passage's copies.

A pair at the threshold shares no coarse band with a probability of 5e-6 and no fine one with 1e-5. Before full sets
are moved, the last bytes of the signatures must agree in ``AGREE`` places, which such a pair misses by six standard
deviations.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, in_arrow, row_keys, set_aside
from exemplar.llm.textbytes import U, mix, pieces, random_words, shingles, text_bytes
from exemplar.operators.graph import connected_components
from exemplar.storage import importable, materialize, release

PERMUTATIONS, ROWS = 64, 4
#: Orders and rows of the bands that are used within buckets of several components.
FINE = 280, 7
#: Classes of shingles by which the overlap of two sets is bounded before they are paired.
PARTS = 128
#: Of 128 places of two signatures; 96 agree on average at a similarity of 75 per cent, with a deviation of 4.9.
AGREE = 66
THRESHOLD = 75  # per cent


def min_max_signature(hashes: np.ndarray, factors: np.ndarray) -> np.ndarray:
    """Smallest and largest value under each keyed order: ``2 * len(factors)`` values, in pairs."""
    low = np.full(len(factors), 2**64 - 1, np.uint64)
    high = np.zeros(len(factors), np.uint64)
    for i in range(0, len(hashes), 4096):
        seen = factors[:, None] * hashes[None, i : i + 4096]
        np.minimum(low, seen.min(axis=1), out=low)
        np.maximum(high, seen.max(axis=1), out=high)
    return np.stack([low, high], axis=1).ravel()


class Banding:
    """Signatures of sets and the keys of their bands."""

    def __init__(self, permutations: int, rows: int, seed: int):
        self.factors = random_words(permutations, seed) | U(1)
        self.steps = random_words(rows, seed + 1) | U(1)
        n_bands = 2 * permutations // rows
        # Values of one band come from as many different orders as it has rows.
        self.spread = np.arange(n_bands * rows).reshape(rows, n_bands).T
        self.marks = random_words(n_bands, seed + 2)

    def __call__(self, hashes: np.ndarray) -> tuple[np.ndarray, bytes]:
        values = min_max_signature(hashes, self.factors)
        keys = mix((mix(values[self.spread]) * self.steps[None, :]).sum(axis=1, dtype=np.uint64) ^ self.marks)
        return keys.astype(np.int64), mix(values).astype(np.uint8).tobytes()


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(arrays).view(np.int64) if arrays else np.zeros(0, np.int64)))


def _signatures(permutations: int, rows: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        banding = Banding(permutations, rows, seed)
        for batch in batches:
            data, bounds = text_bytes(batch.column(1))
            sizes, first, second, bands, sketches = [], [], [], [], []
            for i, j in pieces(bounds):
                for s in shingles(data[bounds[i] : bounds[j]], bounds[i : j + 1] - bounds[i]):
                    sizes.append(len(s))
                    first.append(int(s.sum().astype(np.int64)))
                    second.append(int(mix(s ^ U(seed)).sum().astype(np.int64)))
                    keys, sketch = banding(s) if len(s) else (np.zeros(0, np.int64), b"")
                    bands.append(keys)
                    sketches.append(sketch)
            counts = [pa.array(x, pa.int64()) for x in (sizes, first, second)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *counts, _lists(bands), pa.array(sketches, pa.binary())], ["doc_id", "n_shingles", "h1", "h2", "bands", "sketch"])

    return run


def _fine_bands(permutations: int, rows: int, seed: int):
    """Fine bands of each set, the number of its shingles that another set has too, and how many of those fall into each
    of ``PARTS`` classes: what two sets have in common is at most the sum of the smaller counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        banding = Banding(permutations, rows, seed)
        for batch in batches:
            both = []
            for column in (batch.column(3), batch.column(4)):
                ends = np.cumsum([0, *(x or 0 for x in column.value_lengths().to_pylist())])
                both.append((column.flatten().to_numpy(zero_copy_only=False).view(np.uint64), ends))
            (flat, ends), (alone, at) = both
            keys, counts, profiles = [], [], []
            for i in range(batch.num_rows):
                own = flat[ends[i] : ends[i + 1]]
                keys.append(banding(own)[0])
                shared = own[~np.isin(own, alone[at[i] : at[i + 1]])]
                counts.append(len(shared))
                profiles.append(np.bincount((shared % U(PARTS)).astype(np.int64), minlength=PARTS))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(counts, pa.int64()), _lists(profiles), _lists(keys)], ["node", "n", "component", "shared", "profile", "bands"])

    return run


def _alike(least: int):
    """Pairs whose sketches agree in ``least`` places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (text_bytes(batch.column(k))[0] for k in (4, 5))
            if batch.num_rows:
                same = (x == y).reshape(batch.num_rows, -1).sum(axis=1) >= least
                yield batch.select([0, 1, 2, 3]).filter(pa.array(same))

    return run


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, bounds = text_bytes(batch.column(1))
        for i, j in pieces(bounds):
            found = shingles(data[bounds[i] : bounds[j]], bounds[i : j + 1] - bounds[i])
            ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
            flat = pa.array(np.concatenate(found).view(np.int64) if found else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.ListArray.from_arrays(pa.array(ends), flat)], ["id", "set"])


def _confirmed(pairs: DataFrame, sketches: DataFrame, sets: DataFrame, threshold: int, agree: int) -> DataFrame:
    """The pairs ``(a, na, b, nb)`` whose full sets agree; sets move only where the sketches do."""
    near = pairs.join(sketches.select(F.col("rep").alias("b"), F.col("sketch").alias("kb")), "b")
    near = near.join(sketches.select(F.col("rep").alias("a"), F.col("sketch").alias("ka")), "a")
    near = materialize(near.select("a", "na", "b", "nb", "ka", "kb").transform(in_arrow, _alike(agree), "a long, na long, b long, nb long"), "near")
    both = near.join(sets.select(F.col("id").alias("b"), F.col("set").alias("sb")), "b").join(sets.select(F.col("id").alias("a"), F.col("set").alias("sa")), "a")
    inter = F.size(F.array_intersect("sa", "sb"))
    out = materialize(both.select("a", "b", (F.lit(100) * inter >= F.lit(threshold) * (F.col("na") + F.col("nb") - inter)).alias("ok")).where("ok").select("a", "b"), "links")
    release(near)
    return out


def near_duplicates(docs: DataFrame, permutations: int = PERMUTATIONS, rows: int = ROWS, threshold: int = THRESHOLD, seed: int = 17) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)`` for ``docs(doc_id, text)``.

    Links hold for a similarity of at least ``threshold`` per cent. Null or blank texts have an empty set, link with
    nothing and are kept. Rows that repeat a doc_id with the same text count as copies of each other; columns other
    than doc_id and text are not looked at. An empty table gives an empty result.
    """
    importable(docs.sparkSession)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    agree = AGREE * permutations // PERMUTATIONS
    signed = materialize(base.transform(in_arrow, _signatures(permutations, rows, seed), "doc_id long, n_shingles long, h1 long, h2 long, bands array<long>, sketch binary"), "signatures")
    # Documents with equal sets are one class, under its smallest member.
    classes = materialize(signed.where("n_shingles > 0").groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("rep")), "classes")
    heads = signed.join(classes.select("rep"), F.col("doc_id") == F.col("rep"), "left_semi")
    heads = heads.select(F.col("doc_id").alias("rep"), F.col("n_shingles").alias("n"), "bands", "sketch").dropDuplicates(["rep"])
    cells = heads.select("rep", "n", F.explode("bands").alias("cell"))
    leaders = cells.groupBy("cell").agg(F.min(F.struct("rep", "n")).alias("top"), F.count("*").alias("members")).where("members > 1")
    leaders = leaders.select("cell", F.col("top.rep").alias("a"), F.col("top.n").alias("na"))
    filled = materialize(cells.join(leaders, "cell").select("cell", "a", "na", F.col("rep").alias("b"), F.col("n").alias("nb")), "cells")
    near_size = F.lit(100) * F.least("na", "nb") >= F.lit(threshold) * F.greatest("na", "nb")
    star = materialize(filled.where("a <> b").where(near_size).select("a", "na", "b", "nb").distinct(), "star")
    members = filled.select(F.col("b").alias("doc_id")).distinct()
    sets = materialize(base.join(members, "doc_id", "left_semi").transform(in_arrow, _sets, "id long, set array<long>"), "sets")
    sketches = heads.select("rep", "sketch")
    links = _confirmed(star, sketches, sets, threshold, agree)
    parts = materialize(connected_components(links, "a", "b"), "parts")
    # Members of one bucket that are still apart are compared across the components, where they share a fine band.
    own = filled.select("cell", F.col("b").alias("node"), F.col("nb").alias("n")).join(parts, "node", "left").withColumn("component", F.coalesce("component", "node"))
    mixed = own.groupBy("cell").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("cell")
    apart = own.join(mixed, "cell", "left_semi").select("node", "n", "component").distinct()
    held = materialize(apart.join(sets, apart.node == sets.id).select("node", "n", "component", "set"), "held")
    # Shingles that no other of these sets has are in no overlap.
    alone = held.select("node", F.explode("set").alias("s")).groupBy("s").agg(F.count("*").alias("k"), F.min("node").alias("node")).where("k = 1")
    alone = alone.groupBy("node").agg(F.collect_list("s").alias("alone"))
    fine = held.join(alone, "node", "left").select("node", "n", "component", "set", F.coalesce("alone", F.array().cast("array<long>")).alias("alone"))
    fine = materialize(fine.transform(in_arrow, _fine_bands(*FINE, seed + 7), "node long, n long, component long, shared long, profile array<long>, bands array<long>"), "fine")
    banded = fine.select("node", "component", F.explode("bands").alias("cell"))
    mixed = banded.groupBy("cell").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("cell")
    own = banded.join(mixed, "cell", "left_semi").join(fine.select("node", "n", "shared", "profile"), "node")
    own = materialize(own, "apart")
    left, right = (own.select("cell", *[F.col(c).alias(x + c) for c in ("node", "n", "component", "shared", "profile")]) for x in "ab")
    reach = lambda most: F.lit(100) * most >= F.lit(threshold) * (F.col("an") + F.col("bn") - most)
    overlap = F.aggregate(F.zip_with("aprofile", "bprofile", lambda x, y: F.least(x, y)), F.lit(0).cast("long"), lambda s, x: s + x)
    met = left.join(right.withColumnRenamed("cell", "bcell"), (F.col("cell") == F.col("bcell")) & (F.col("acomponent") < F.col("bcomponent")) & reach(F.least("ashared", "bshared")) & reach(overlap))
    across = materialize(met.select(F.col("anode").alias("a"), F.col("an").alias("na"), F.col("bnode").alias("b"), F.col("bn").alias("nb")).distinct(), "across")
    more = _confirmed(across, sketches, sets, threshold, agree)
    joined = materialize(connected_components(links.unionByName(more), "a", "b"), "components")
    release(filled, star, sets, parts, held, fine, own, across)
    full = (
        signed.select("doc_id", "n_shingles", "h1", "h2")
        .join(classes.select("h1", "h2", F.col("n_shingles").alias("n"), "rep"), ["h1", "h2"], "left")
        .withColumn("rep", F.when(F.col("n_shingles") > 0, F.col("rep")).otherwise(F.col("doc_id")))
        .select("doc_id", "n_shingles", "rep")
    )
    return full.join(joined, full.rep == joined.node, "left").select(
        "doc_id", "n_shingles", F.coalesce("component", "rep").alias("component_id"), (F.col("doc_id") == F.coalesce("component", "rep")).alias("kept")
    )


def op9_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one row of each near-duplicate group stays, the one with the smallest id.

    Rows are told apart by :func:`row_keys`, so rows that repeat an id are copies only where their texts are alike, and
    rows with a null id stay unless they are alike to a row with an id or to an earlier one without.
    """
    docs, back = set_aside(docs)
    keyed = row_keys(docs)
    kept = near_duplicates(keyed.select(F.col("_row").alias("doc_id"), "text")).where("kept").select(F.col("doc_id").alias("_kept"))
    return keyed.join(kept, F.col("_row") == F.col("_kept"), "left_semi").select(*back)
