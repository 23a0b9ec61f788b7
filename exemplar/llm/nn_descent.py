"""Near-duplicate vectors by descent on a neighbour graph.

Vectors are compared within their label. The graph starts from the leaves of random projection trees and is refined by
joining the neighbours of each vector, in both directions, with one another: a neighbour of a neighbour is likely to be
a neighbour. A list holds a vector's ``k`` nearest of those met, however near, so every vector has routes to others. A
list whose last one still reaches the threshold is saturated and doubles. Rounds go on
until hardly an entry near the threshold is new.

Edges of the lists that reach the threshold give the components. All links of a vector lie within its component, so
links are then counted there, in double precision, by pairs of blocks that are dealt over the tasks; a group of near
copies costs its lists and counts and never a row for each of its links. An audit scans all vectors for a fixed number
of queries, half of them with few links or nearly one; where not all links of enough queries were counted the graph
gets further trees and longer lists, and in the end an error.

Vectors that are equal bit for bit are one node with a weight, so a group of copies costs one node.
"""

from __future__ import annotations

import logging
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from exemplar.llm.common import in_arrow, table
from exemplar.llm.textbytes import mix
from exemplar.operators.graph import connected_components
from exemplar.storage import importable, materialize, n_shuffle, release

THRESHOLD = 0.98
NEIGHBOURS, TREES, LEAF, QUERIES = 12, 8, 96, 400
#: Rows of one key, or vectors of one component, that are compared at a time.
BLOCK = 512
#: Lists double up to so many times their first length in an attempt; links beyond are counted within components.
LONGEST = 4
#: Entries of lists this far below the threshold and above tell whether a round still finds something.
MARGIN = 0.1
EDGE = "u long, v long, sim double"
log = logging.getLogger(__name__)


def _rows(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 1)


def unit_rows(x: np.ndarray) -> np.ndarray:
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _leaf_keys(trees: int, bits: int, seed: int):
    """A leaf of each tree for each vector: the signs against hyperplanes that depend on the label and the tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x, label, want = _rows(b.column(2)), b.column(1).to_numpy(zero_copy_only=False), b.column(3).to_numpy(zero_copy_only=False)
            planes = np.random.Generator(np.random.PCG64(seed)).standard_normal((trees * bits, x.shape[1]))
            signs = (x @ planes.T > 0).reshape(len(x), trees, bits)
            used = np.arange(bits)[None, :] < want[:, None]
            code = ((signs & used[:, None, :]) * (1 << np.arange(bits))).sum(axis=2).astype(np.int64)
            keys = mix(mix((code * trees + np.arange(trees)).astype(np.uint64)) ^ label.astype(np.int64).view(np.uint64)[:, None]).view(np.int64)
            ends = np.arange(len(x) + 1, dtype=np.int32) * trees
            yield pa.RecordBatch.from_arrays([b.column(0), pa.ListArray.from_arrays(pa.array(ends), pa.array(keys.ravel()))], ["id", "leaves"])

    return run


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple[np.ndarray, ...], ...]]:
    """Pairs of blocks of rows ``(id, bar, fresh, vector)`` of one key, from rows sorted by key: each block with itself
    and with the one before it. A key of any size passes in blocks of ``BLOCK`` rows, two of which are held."""
    held: list[pa.RecordBatch] = []
    n, last, before = 0, None, None

    def rows(t: pa.Table):
        ids, bar, fresh = (t.column(k).to_numpy() for k in (1, 2, 3))
        return ids, bar, fresh, _rows(t.column(4).combine_chunks())

    def flush():
        nonlocal held, n, before
        now = rows(pa.Table.from_batches(held))
        held, n, old, before = [], 0, before, now
        yield now, now
        if old is not None:
            yield old, now

    for batch in batches:
        keys = batch.column(0).to_numpy()
        cuts = np.append(np.flatnonzero(np.append(True, keys[1:] != keys[:-1])), len(keys)).tolist() if len(keys) else []
        for i, j in zip(cuts[:-1], cuts[1:]):
            if keys[i] != last:
                if held:
                    yield from flush()
                before, last = None, keys[i]
            while i < j:
                m = min(j - i, BLOCK - n)
                held.append(batch.slice(i, m))
                i, n = i + m, n + m
                if n == BLOCK:
                    yield from flush()
    if held:
        yield from flush()


def _nearest(sim: np.ndarray, ids: np.ndarray, others: np.ndarray, bar: np.ndarray, allowed: np.ndarray, k: int) -> list[np.ndarray]:
    """For each row its ``k`` nearest columns above its bar."""
    sim = np.where(allowed & (sim > bar[:, None]) & (ids[:, None] != others[None, :]), sim, -4.0)
    if sim.shape[1] > k:
        j = np.argpartition(-sim, k - 1, axis=1)[:, :k]
        s = np.take_along_axis(sim, j, axis=1)
    else:
        j, s = np.broadcast_to(np.arange(sim.shape[1]), sim.shape), sim
    row, col = np.nonzero(s > -4.0)
    return [ids[row], others[j[row, col]], s[row, col]]


def _join_lists(k: int):
    """For each row of a key the nearest others of the key that may enter its list: pairs with a fresh one among them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, n = [], 0
        for (ia, ba, fa, xa), (ib, bb, fb, xb) in _blocks(batches):
            allowed = fa[:, None] | fb[None, :]
            if not allowed.any():
                continue
            sim = xa @ xb.T
            found = [_nearest(sim, ia, ib, ba, allowed, k)]
            if ia is not ib:
                found.append(_nearest(sim.T, ib, ia, bb, allowed.T, k))
            out += found
            n += sum(len(f[0]) for f in found)
            if n > 100_000:
                yield _unique(out)
                out, n = [], 0
        if n:
            yield _unique(out)

    return run


def _unique(found: list[list[np.ndarray]]) -> pa.RecordBatch:
    u, v, s = (np.concatenate(x) for x in zip(*found))
    order = np.lexsort((v, u))
    u, v, s = u[order], v[order], s[order]
    keep = np.append(True, (u[1:] != u[:-1]) | (v[1:] != v[:-1]))
    return pa.RecordBatch.from_arrays([pa.array(u[keep]), pa.array(v[keep]), pa.array(s[keep])], ["u", "v", "sim"])


def _dealt(keyed: DataFrame, key: str, size: int, partitions: int) -> DataFrame:
    """Hot keys, of which there are at most eight for each partition, are dealt into parts of about ``size`` rows."""
    counts = keyed.groupBy(key).agg(F.count("*").alias("_n"))
    total = counts.agg(F.sum("_n")).first()[0] or 0
    hot = F.broadcast(counts.where((F.col("_n") > 4 * size) & (F.col("_n") * 8 * partitions > total)).select(F.col(key).alias("_k"), F.ceil(F.col("_n") / size).alias("_parts")))
    part = F.pmod(F.xxhash64(F.lit("part"), "id"), F.col("_parts"))
    return keyed.join(hot, F.col(key) == F.col("_k"), "left").withColumn(key, F.when(F.col("_k").isNull(), F.col(key)).otherwise(F.xxhash64(key, part))).drop("_k", "_parts")


def _near_within(nodes: DataFrame, keyed: DataFrame, partitions: int, k: int) -> DataFrame:
    """Candidates from joining ``keyed(key, id, bar, fresh)`` within each key; vectors travel with their rows."""
    rows = _dealt(keyed, "key", BLOCK, partitions).join(nodes.select("id", "unit"), "id").select("key", "id", "bar", "fresh", "unit")
    return rows.repartition(partitions, "key").sortWithinPartitions("key").transform(in_arrow, _join_lists(k), EDGE)


def _merged(lists: DataFrame | None, found: DataFrame, sizes: DataFrame, k: int, partitions: int) -> DataFrame:
    """Lists ``(u, v, sim, rank, size, fresh)`` of the nearest neighbours of each node, as many as its list holds."""
    rows = found.withColumn("fresh", F.lit(True))
    if lists is not None:
        rows = rows.unionByName(lists.select("u", "v", "sim", F.lit(False).alias("fresh")))
    rows = rows.repartition(partitions, "u").groupBy("u", "v").agg(F.max("sim").alias("sim"), F.min("fresh").alias("fresh"))
    rank = F.row_number().over(Window.partitionBy("u").orderBy(F.desc("sim"), "v"))
    size = F.coalesce("size", F.lit(k)).alias("size")
    return rows.withColumn("rank", rank).join(sizes, rows.u == sizes.id, "left").select("u", "v", "sim", "rank", size, "fresh").where("rank <= size")


def _counts(threshold: float):
    """Links between the members of two blocks of a component: for each member the weight and number of its partners."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None
        for batch in batches:
            keys = batch.column(0).to_numpy()
            cuts = np.append(np.flatnonzero(np.append(True, keys[1:] != keys[:-1])), len(keys)).tolist() if len(keys) else []
            for i, j in zip(cuts[:-1], cuts[1:]):
                if held and keys[i] != last:
                    yield counted(pa.Table.from_batches(held))
                    held = []
                last = keys[i]
                held.append(batch.slice(i, j - i))
        if held:
            yield counted(pa.Table.from_batches(held))

    def counted(t: pa.Table) -> pa.RecordBatch:
        ids, weight, side = (t.column(k).to_numpy() for k in (1, 2, 3))
        x = _rows(t.column(4).combine_chunks())
        # Side 0 and 1 are the blocks of a pair; side 2 is one block with itself.
        a, b = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
        near = x[a] @ x[b].T >= threshold
        near &= ids[a][:, None] != ids[b][None, :]
        w, n = [near @ weight[b]], [near.sum(axis=1)]
        own = [ids[a]]
        if (side != 2).any():
            w.append(weight[a] @ near)
            n.append(near.sum(axis=0))
            own.append(ids[b])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(own)), pa.array(np.concatenate(w).astype(np.int64)), pa.array(np.concatenate(n).astype(np.int64))], ["id", "w", "n"])

    return run


def _links_within(nodes: DataFrame, parts: DataFrame, threshold: float, partitions: int) -> DataFrame:
    """``(id, others, n)``: weight and number of the nodes linked to each node, all within its component.

    A component is cut into blocks by a hash, and each pair of its blocks is a row of work, however large it is.
    """
    sizes = parts.groupBy("component").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    own = parts.join(sizes, "component").select(F.col("node").alias("id"), "component", "blocks", F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("blocks")).cast("int").alias("block"))
    # Block b meets each of the blocks; the smaller of the two comes first.
    met = own.select("id", "component", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    lo, hi = F.least("block", "other"), F.greatest("block", "other")
    side = F.when(F.col("block") == F.col("other"), 2).when(F.col("block") < F.col("other"), 0).otherwise(1).cast("int")
    rows = met.select(F.xxhash64("component", lo, hi).alias("key"), "id", side.alias("side")).join(nodes.select("id", "unit", "weight"), "id").select("key", "id", "weight", "side", "unit")
    counts = rows.repartition(partitions, "key").sortWithinPartitions("key").transform(in_arrow, _counts(threshold), "id long, w long, n long")
    return counts.groupBy("id").agg(F.sum("w").alias("others"), F.sum("n").alias("n"))


def _scan(queries: list[tuple[int, int, list[float]]], threshold: float):
    """Links of the queries by a full scan."""
    ids = np.array([q[0] for q in queries], np.int64)
    labels = np.array([q[1] for q in queries], np.int64)
    x = np.array([q[2] for q in queries], np.float64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own, label, y = b.column(0).to_numpy(), b.column(1).to_numpy(), _rows(b.column(2))
            if not len(own):
                continue
            hit = (y @ x.T >= threshold) & (label[:, None] == labels[None, :]) & (own[:, None] != ids[None, :])
            i, j = np.nonzero(hit)
            yield pa.RecordBatch.from_arrays([pa.array(ids[j]), pa.array(own[i])], ["q", "v"])

    return run


def _nodes(vectors: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Usable rows, and one node for each distinct vector of a label: ``(id, label, unit, weight)``."""
    value = F.transform(F.col("embedding").cast("array<double>"), lambda x: x)
    norm = F.sqrt(F.aggregate(value, F.lit(0.0), lambda s, x: s + x * x))
    fine = F.col("embedding").isNotNull() & ~F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("long").alias("label"), value.alias("value"), fine.alias("fine"), norm.alias("norm"))
    usable = F.coalesce(F.col("fine") & (F.col("norm") > 0) & F.col("label").isNotNull() & F.col("vec_id").isNotNull(), F.lit(False))
    rows = rows.withColumn("key", F.when(usable, F.sha2(F.concat_ws(",", "label", F.array_join("value", ",")), 256)))
    rows = materialize(rows.select("vec_id", "label", "key", F.when(usable, F.transform("value", lambda x: x / F.col("norm"))).alias("unit")), "vectors")
    nodes = rows.where("key is not null").groupBy("key").agg(F.min("vec_id").alias("id"), F.count("*").alias("weight"))
    full = rows.join(nodes.select("key", "id", "weight"), "key").where("vec_id = id").dropDuplicates(["id"]).select("id", "label", "unit", "weight", "key", F.size("unit").alias("dim"))
    return rows, materialize(full, "nodes")


def neighbour_links(
    vectors: DataFrame, threshold: float = THRESHOLD, k: int = NEIGHBOURS, trees: int = TREES, rounds: int = 8, recall: float = 0.999, least: float = 0.99, seed: int = 31, attempts: int = 4, audit: list[dict] | None = None
) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)`` for ``vectors(vec_id, embedding, label)``.

    Vectors without a label, null or zero ones, and those with null or non-finite components link with nothing. Vectors
    of different lengths do not link. Rows that repeat a vec_id count as copies of one vector. Columns other than the
    three are not looked at; an empty table gives an empty result.

    Each attempt's audit is logged and put in ``audit``: queries with links, and how many of them had all counted. While
    their share is below ``recall`` another attempt follows; if that of the last is below ``least`` an error is raised.
    """
    spark = importable(vectors.sparkSession)
    parts = n_shuffle(spark)
    rows, nodes = _nodes(vectors)
    # Labels of one length of vector are compared; each gets as many splits as bring its leaves to LEAF vectors.
    groups = nodes.groupBy("label", "dim").agg(F.count("*").alias("n"))
    want = F.greatest(F.lit(0), F.ceil(F.log2(F.col("n") / LEAF))).cast("int")
    grouped = groups.select("label", "dim", want.alias("splits"), F.xxhash64("label", "dim").alias("part"))
    placed = materialize(nodes.join(grouped, ["label", "dim"]).select("id", "part", "unit", "splits", "label", "dim"), "placed")
    bits = int(placed.agg(F.max("splits")).first()[0] or 0) or 1
    dims = [r[0] for r in placed.select("dim").distinct().collect()]
    lists, links, counts = None, None, None
    sizes = spark.createDataFrame([], "id long, size int")
    for attempt in range(attempts if dims else 0):
        leaves = None
        # More splits need more trees for the same chance that two near vectors share a leaf of one.
        n_trees = trees + bits // 4
        for dim in dims:
            own = placed.where(F.col("dim") == dim).select("id", "part", "unit", "splits")
            got = own.transform(in_arrow, _leaf_keys(n_trees, bits, seed + 1000 * attempt + dim), "id long, leaves array<long>")
            leaves = got if leaves is None else leaves.unionByName(got)
        keyed = leaves.select("id", F.explode("leaves").alias("key"), F.lit(-2.0).alias("bar"), F.lit(True).alias("fresh"))
        keyed = materialize(keyed, "leaves")
        old, lists = lists, materialize(_merged(lists, _near_within(nodes, keyed, parts, k), sizes, k, parts), "lists")
        release(keyed, *([old] if old is not None else []))
        for turn in range(rounds):
            state = lists.groupBy("u", "size").agg(F.min("sim").alias("low"), F.count("*").alias("n"))
            full = F.col("n") >= F.col("size")
            bars = state.select(F.col("u").alias("id"), F.when(full, F.col("low")).otherwise(-2.0).alias("bar"))
            # A saturated list doubles before its next join.
            grows = full & (F.col("low") >= threshold) & (F.col("size") < k * LONGEST << attempt)
            grown = materialize(state.select(F.col("u").alias("id"), F.when(grows, F.col("size") * 2).otherwise(F.col("size")).cast("int").alias("size"), grows.alias("grows")), "sizes")
            around = lists.select(F.col("u").alias("key"), F.col("v").alias("id"), "fresh").unionByName(lists.select(F.col("v").alias("key"), F.col("u").alias("id"), "fresh"))
            around = around.unionByName(nodes.select(F.col("id").alias("key"), "id", F.lit(False).alias("fresh"))).groupBy("key", "id").agg(F.max("fresh").alias("fresh"))
            bars = bars.join(grown.where("grows").select(F.col("id").alias("_g")), F.col("id") == F.col("_g"), "left").select("id", F.when(F.col("_g").isNull(), F.col("bar")).otherwise(-2.0).alias("bar"))
            keyed = materialize(around.join(bars, "id", "left").select("key", "id", F.coalesce("bar", F.lit(-2.0)).alias("bar"), "fresh"), "around")
            sizes = grown.select("id", "size")
            new = materialize(_merged(lists, _near_within(nodes, keyed, parts, k), sizes, k, parts), "lists")
            release(lists, keyed)
            lists = new
            near = F.col("sim") >= threshold - MARGIN
            changed, entries = lists.agg(F.count_if(F.col("fresh") & near), F.count_if(near)).first()
            if changed <= 0.001 * entries and not grown.where("grows").limit(1).count():
                break
        links = materialize(lists.where(F.col("sim") >= threshold).select("u", "v"), "links")
        found = materialize(connected_components(links, "u", "v"), "components")
        counts = materialize(_links_within(nodes, found, threshold, parts), "counts")
        # Audit against a full scan, for vectors chosen by a hash: any, and those with few links or nearly one.
        order = F.xxhash64(F.lit("audit"), F.lit(attempt), "id")
        near = lists.groupBy(F.col("u").alias("id")).agg(F.max("sim").alias("top"), F.count_if(F.col("sim") >= threshold).alias("own")).where((F.col("top") >= threshold - MARGIN) & (F.col("own") <= 3)).select("id")
        asked = placed.orderBy(order, "id").limit(QUERIES // 2).unionByName(placed.join(near, "id", "left_semi").orderBy(order, "id").limit(QUERIES // 2)).select("id", "part", "unit").collect()
        truth = None
        for dim in {len(r.unit) for r in asked}:
            own = [(r.id, r.part, list(r.unit)) for r in {r.id: r for r in asked}.values() if len(r.unit) == dim]
            t = placed.where(F.col("dim") == dim).select("id", "part", "unit").transform(in_arrow, _scan(own, threshold), "q long, v long")
            truth = t if truth is None else truth.unionByName(t)
        per = truth.groupBy("q").agg(F.count("*").alias("want")).join(counts.select("id", "n"), F.col("q") == F.col("id"), "left")
        asked_n, whole = per.agg(F.count("*"), F.count_if(F.col("n") >= F.col("want"))).first()
        result = {"attempt": attempt + 1, "queries_with_links": asked_n, "whole": whole}
        log.info("audit of the neighbour graph: %s", result)
        if audit is not None:
            audit.append(result)
        if whole >= recall * asked_n:
            break
        if attempt == attempts - 1:
            if whole < least * asked_n:
                raise ValueError(f"after {attempts} attempts only {whole} of {asked_n} audited vectors had all their links")
        else:
            release(links, found, counts)
    if counts is None:
        counts, found = spark.createDataFrame([], "id long, others long, n long"), spark.createDataFrame([], "node long, component long")
    node = nodes.select("id", "weight", "key").join(counts.select(F.col("id").alias("_i"), "others"), F.col("id") == F.col("_i"), "left").join(found, F.col("id") == found.node, "left")
    node = node.select("key", "id", (F.col("weight") - 1 + F.coalesce("others", F.lit(0))).alias("n"), F.coalesce("component", "id").alias("c"))
    out = rows.select("vec_id", "key").join(node, "key", "left")
    component = F.coalesce("c", "vec_id")
    release(placed, *([lists] if lists is not None else []))
    return out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def op1_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbour_links(table(spark, sf_dir, "embeddings"))

