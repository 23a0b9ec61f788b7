"""BPE encoding and decoding of whole texts.

Texts of up to ``TREE`` bytes are encoded where they are. Longer ones are cut in halves again and again, wherever the
middle falls; the leaves are rows that are dealt over all tasks and encoded there, and a document's leaves then meet in
one task, which joins them two by two by encoding windows around the joins again. So a text of any length is encoded by
many tasks; what is left to one is to gather its ids, which are its result anyway.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, in_arrow
from exemplar.llm.textbytes import pieces, text_bytes
from exemplar.llm.wordbpe import Leaf, Pool, encoder, halves
from exemplar.storage import importable, n_shuffle


#: Bytes from which a text goes the way of the tree, and the most bytes of a leaf.
TREE, LEAF = 1 << 15, 1 << 13


def _some(column: pa.Array) -> Iterator[tuple[int, int]]:
    yield from pieces(text_bytes(column)[1], 2 << 20)


def _joined(which: np.ndarray, at: np.ndarray, pool: Pool, names: pa.Array) -> pa.Array:
    """Each text's decoded pieces, joined by blanks; pieces without ids leave nothing."""
    keep = (pool.sizes > 0)[which]
    before = np.concatenate([[0], np.cumsum(keep)])
    parts = names.take(pa.array(which[keep]))
    return pc.binary_join(pa.ListArray.from_arrays(pa.array(before[at].astype(np.int32)), parts), " ")


def _result(keys: pa.Array, ids: np.ndarray, bounds: np.ndarray, decoded: pa.Array, digest: bool) -> pa.RecordBatch:
    if not digest:
        listed = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids.astype(np.int32)))
        return pa.RecordBatch.from_arrays([keys, listed, decoded.cast(pa.string())], ["doc_id", "ids", "decoded"])
    raw, text = memoryview(ids.astype("<u4").tobytes()), text_bytes(decoded)
    whole = memoryview(np.ascontiguousarray(text[0]))
    sums = [[hashlib.sha256(x[k * a : k * b]).hexdigest() for a, b in zip(at[:-1].tolist(), at[1:].tolist())] for x, at, k in ((raw, bounds, 4), (whole, text[1], 1))]
    return pa.RecordBatch.from_arrays([keys, pa.array(np.diff(bounds), pa.int64()), *[pa.array(x, pa.string()) for x in sums]], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])


def _codes(path: str | None, digest: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            for i, j in _some(batch.column(1)):
                every, bounds, which, at, ids = enc.encode(batch.column(1).slice(i, j - i))
                yield _result(batch.column(0).slice(i, j - i), every, bounds, _joined(which, at, ids, enc.decode_pieces(ids)), digest)

    return run


def _leaves(leaf: int):
    """Leaves of texts: ``(row, doc_id, leaf, raw)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                raw = text.encode()
                spans = halves(len(raw), leaf)
                cuts = []
                for _, b in spans:
                    # Not within a character.
                    while b < len(raw) and 0x80 <= raw[b] < 0xC0:
                        b += 1
                    cuts.append(b)
                parts = [raw[a:b] for a, b in zip([0, *cuts[:-1]], cuts)]
                yield pa.RecordBatch.from_arrays([pa.array([row] * len(parts)), pa.array([doc] * len(parts), pa.int64()), pa.array(range(len(parts)), pa.int32()), pa.array(parts, pa.binary())], ["row", "doc_id", "leaf", "raw"])

    return run


def _encoded(path: str | None):
    """Each leaf's first and last piece and the ids between them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            own = [enc.leaf_of(x) for x in batch.column(3).to_pylist()]
            ids = pa.array([None if x.ids is None else x.ids.astype("<u4").tobytes() for x in own], pa.binary())
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array([x.head for x in own], pa.binary()), ids, pa.array([x.tail for x in own], pa.binary())], ["row", "doc_id", "leaf", "head", "ids", "tail"])

    return run


def _concatenated(path: str | None, digest: bool):
    """The documents of leaves sorted by row and place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        held: list[Leaf] = []
        last = None

        def whole() -> pa.RecordBatch:
            ids = enc.tree_of(held)
            return _result(pa.array([last[1]], pa.int64()), ids, np.array([0, len(ids)]), pa.array([enc.decoded(ids)], pa.large_string()), digest)

        for batch in batches:
            for row, doc, _, head, ids, tail in zip(*(c.to_pylist() for c in batch.columns)):
                if last is not None and row != last[0]:
                    yield whole()
                    held = []
                last = row, doc
                held.append(Leaf(head, None if ids is None else np.frombuffer(ids, "<u4"), tail))
        if held:
            yield whole()

    return run


def _run(docs: DataFrame, path: str | None, digest: bool, tree: int, leaf: int) -> DataFrame:
    spark = importable(docs.sparkSession)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" if digest else "doc_id long, ids array<int>, decoded string"
    long = F.octet_length("text") > tree
    here = base.where(~long).transform(in_arrow, _codes(path, digest), schema)
    cut = base.where(long).select(F.monotonically_increasing_id().alias("row"), "doc_id", "text").transform(in_arrow, _leaves(leaf), "row long, doc_id long, leaf int, raw binary")
    n = n_shuffle(spark)
    coded = cut.repartition(n, "row", "leaf").transform(in_arrow, _encoded(path), "row long, doc_id long, leaf int, head binary, ids binary, tail binary")
    return here.unionByName(coded.repartition(n, "row").sortWithinPartitions("row", "leaf").transform(in_arrow, _concatenated(path, digest), schema))


def encode_decode(docs: DataFrame, path: str | None = None, tree: int = TREE, leaf: int = LEAF) -> DataFrame:
    """``(doc_id, ids array<int>, decoded)`` of whole texts, as the library encodes them and decodes its ids.

    Null and empty texts have no ids and decode to an empty string; a repeated row gives its row again; columns other
    than doc_id and text are not looked at. An empty table gives an empty result. Only leaves of texts over ``tree``
    bytes are shuffled; a lost task is run again on its own input.
    """
    return _run(docs, path, False, tree, leaf)


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The digests of :func:`encode_decode`, taken in the worker so that ids and decoded texts never leave it."""
    return _run(documents(spark, sf_dir), None, True, TREE, LEAF)
