"""Packing of tokenised documents into sequences by bin completion.

Documents longer than a sequence are cut into full sequences and a rest. What remains to be packed is a multiset of
lengths below the capacity, so the whole problem is a histogram with one count per length whatever the number of
documents. The plan is made on that histogram: fillings around the largest length that is left are enumerated without
those that another one dominates, a branch is left when its waste cannot reach fewer sequences than the best plan, and
the first plan to beat is the best-fit one or a better one of a narrow search. A filling is first used as often as its lengths last, so a plan has a few
thousand lines however many sequences it has; lower numbers are tried on the way back. Pieces are then numbered within
their length and take the places of the plan.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import dense_rank_within, documents, in_arrow
from exemplar.llm.textbytes import pieces, text_bytes
from exemplar.llm.wordbpe import encoder
from exemplar.storage import importable, materialize

CAPACITY, END = 2048, 0


class Line(NamedTuple):
    """A filling, as ``(length, how often)`` from the longest on, and the number of sequences that get it."""

    filling: tuple[tuple[int, int], ...]
    times: int


def _used(filling: tuple[tuple[int, int], ...]) -> int:
    return sum(size * n for size, n in filling)


class _Stock:
    """Lengths that are left, with their counts, and the sorted lengths for best-fit look-ups."""

    def __init__(self, counts: dict[int, int]):
        self.n = {k: v for k, v in counts.items() if v > 0}
        self.sizes = sorted(self.n)

    def largest_up_to(self, room: int) -> int | None:
        i = bisect.bisect_right(self.sizes, room)
        return self.sizes[i - 1] if i else None

    def take(self, filling: tuple[tuple[int, int], ...], times: int) -> None:
        for size, n in filling:
            self.n[size] -= n * times
            if not self.n[size]:
                del self.n[size]
                self.sizes.pop(bisect.bisect_left(self.sizes, size))

    def put(self, filling: tuple[tuple[int, int], ...], times: int) -> None:
        for size, n in filling:
            if size not in self.n:
                self.n[size] = 0
                bisect.insort(self.sizes, size)
            self.n[size] += n * times


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Sequences that any plan needs: the total, or the pieces over half a sequence with what cannot join them."""
    total = sum(k * v for k, v in counts.items())
    best = -(-total // capacity)
    sizes = sorted(k for k, v in counts.items() if v)
    above = [0] * (capacity + 2)
    weight = [0] * (capacity + 2)
    for k in sizes:
        above[k], weight[k] = counts[k], k * counts[k]
    for k in range(capacity - 1, -1, -1):
        above[k] += above[k + 1]
        weight[k] += weight[k + 1]
    half = capacity // 2 + 1
    for small in [1, *[k for k in sizes if k <= capacity // 2]]:
        alone = above[capacity - small + 1]  # nothing of this length or longer joins these
        large = above[half] - above[max(half, capacity - small + 1)]
        room = large * capacity - (weight[half] - weight[max(half, capacity - small + 1)])
        rest = weight[small] - weight[half] - room
        best = max(best, alone + large + max(0, -(-rest // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int) -> list[Line]:
    """Each sequence takes the longest piece that is left, then again and again the longest that still fits."""
    stock, plan = _Stock(counts), []
    while stock.sizes:
        room, filling = capacity, []
        while room and (size := stock.largest_up_to(room)) is not None:
            left = stock.n[size] - sum(n for s, n in filling if s == size)
            n = min(left, room // size)
            if n <= 0:
                i = bisect.bisect_left(stock.sizes, size)
                while n <= 0 and i > 0:
                    i -= 1
                    size = stock.sizes[i]
                    n = min(stock.n[size] - sum(m for s, m in filling if s == size), room // size)
                if n <= 0:
                    break
            filling.append((size, n))
            room -= size * n
        merged: dict[int, int] = {}
        for size, n in filling:
            merged[size] = merged.get(size, 0) + n
        line = tuple(sorted(merged.items(), reverse=True))
        times = min(stock.n[size] // n for size, n in line)
        stock.take(line, times)
        plan.append(Line(line, times))
    return plan


def _some_fillings(stock: _Stock, capacity: int, wide: int) -> list[tuple[tuple[int, int], ...]]:
    """At most ``wide`` fillings around the largest length, least waste first, of few that long pieces give.

    Neither all undominated fillings nor only those: this serves the first plan alone.
    """
    top = stock.sizes[-1]
    found: dict[tuple[tuple[int, int], ...], int] = {}

    def grow(room: int, chosen: list[int], limit: int) -> None:
        size = stock.largest_up_to(min(room, limit))
        if size is None or len(found) >= 8 * wide:
            line: dict[int, int] = {}
            for s in [top, *chosen]:
                line[s] = line.get(s, 0) + 1
            found[tuple(sorted(line.items(), reverse=True))] = room
            return
        i, tries = bisect.bisect_left(stock.sizes, size), 0
        # An exact fit dominates every shorter piece.
        while i >= 0 and tries < (1 if size == room else 4 if len(chosen) < 3 else 1):
            size = stock.sizes[i]
            if stock.n[size] > chosen.count(size) + (size == top):
                grow(room - size, [*chosen, size], size)
                tries += 1
                if room - size == 0:
                    break
            i -= 1
        if not tries:
            line = {}
            for s in [top, *chosen]:
                line[s] = line.get(s, 0) + 1
            found[tuple(sorted(line.items(), reverse=True))] = room

    grow(capacity - top, [], top)
    return sorted(found, key=lambda f: (found[f], sum(n for _, n in f)))[:wide]


def _first_plan(counts: dict[int, int], capacity: int, nodes: int, wide: int = 4) -> list[Line]:
    """A plan for the search to beat: best fit, or a better one from a narrow search over few fillings."""
    bound = lower_bound(counts, capacity)
    best = best_fit(counts, capacity)
    best_n = sum(line.times for line in best)
    total = sum(k * v for k, v in counts.items())
    spent = 0
    stock, path = _Stock(counts), []
    open_: list[tuple[list[tuple[tuple[int, int], ...]], int]] = []
    used = waste = 0
    going = best_n > bound and bool(stock.sizes)
    if going:
        open_.append((_some_fillings(stock, capacity, wide)[::-1], 0))
    while going and open_ and spent < nodes:
        spent += 1
        choices, _ = open_[-1]
        if not choices:
            open_.pop()
            if path:
                line = path.pop()
                stock.put(line.filling, line.times)
                used -= line.times
                waste -= line.times * (capacity - _used(line.filling))
            continue
        filling = choices.pop()
        times = min(stock.n[size] // n for size, n in filling)
        lost = times * (capacity - _used(filling))
        # Even without further waste this would not save a sequence.
        if -(-(total + waste + lost) // capacity) >= best_n:
            continue
        stock.take(filling, times)
        path.append(Line(filling, times))
        used, waste = used + times, waste + lost
        if not stock.sizes:
            if used < best_n:
                best, best_n = list(path), used
                if best_n == bound:
                    break
            line = path.pop()
            stock.put(line.filling, line.times)
            used, waste = used - line.times, waste - line.times * (capacity - _used(line.filling))
            continue
        open_.append((_some_fillings(stock, capacity, wide)[::-1], 0))
    return best


def _spread(bits: int, most: int) -> int:
    """Each set bit and the ``most`` places above it."""
    have = 1
    while have <= most:
        step = min(have, most + 1 - have)
        bits |= bits << step
        have += step
    return bits


def fillings(stock: _Stock, capacity: int, most: int, after: tuple[tuple[int, int], ...] | None, tries: list[int]) -> Iterator[tuple[tuple[int, int], ...]]:
    """All undominated fillings around the largest length, least waste first, then longer pieces first.

    A filling is dominated if a length that is left over can take the place of some of its pieces, or of none, and
    still fits: what goes would fit where that length came from. With a waste of w these are lengths up to w above a
    sum of pieces, and lengths equal to a sum of several. Fillings that waste more than ``most`` or come before
    ``after`` are left out. Each length tried takes one from ``tries``; at none the fillings end. The stock must be the
    same whenever the next filling is asked for; sums that its lengths reach are worked out anew then, not held.
    """
    top = stock.sizes[-1]
    room = capacity - top
    sizes = stock.sizes[: bisect.bisect_right(stock.sizes, room)]
    have = [stock.n[s] - (s == top) for s in sizes]
    spare = sum(1 << s for s, n in zip(sizes, have) if n)
    sums: list[int] = []

    def reach(k: int, total: int) -> bool:
        """Whether the ``k`` shortest lengths have pieces with this sum."""
        if not sums:
            mask = (1 << room + 1) - 1
            sums.append(1)
            for s, n in zip(sizes, have):
                bits, left, step = sums[-1], min(n, room // s), 1
                while left:
                    step = min(step, left)
                    bits |= bits << s * step & mask
                    left, step = left - step, 2 * step
                sums.append(bits)
        return bool(sums[k] >> total & 1)

    def grow(k: int, left: int, chosen: tuple[tuple[int, int], ...], free: int, one: int, many: int, tight: bool) -> Iterator[tuple[tuple[int, int], ...]]:
        # ``one`` has the sums of the pieces chosen, ``many`` those of two or more of them.
        if not left:
            if not (tight or (_spread(one << 1, waste - 1) if waste else 0) & free or many & free):
                yield chosen
            return
        bound = after_rest[len(chosen)] if tight and len(chosen) < len(after_rest) else None
        while k and reach(k, left):
            k -= 1
            s = sizes[k]
            if s > left or bound and s > bound[0]:
                continue
            for c in range(min(have[k], left // s), 0, -1):
                if bound and (s, c) > bound or not reach(k, left - c * s):
                    continue
                if tries[0] <= 0:
                    return
                tries[0] -= 1
                now, several = one, many
                for _ in range(c):
                    several |= several << s | (now & ~1) << s
                    now |= now << s
                rest = free & ~(1 << s) if c == have[k] else free
                # Shorter lengths may still be used up, longer ones stay over.
                if ((_spread(now << 1, waste - 1) if waste else 0) | several) & (rest >> s + 1 << s + 1):
                    continue
                yield from grow(k, left - c * s, (*chosen, (s, c)), rest, now, several, bound == (s, c))

    after_rest: tuple[tuple[int, int], ...] = ()
    first = 0
    if after is not None:
        first = capacity - _used(after)
        after_rest = tuple((s, n - (s == top)) for s, n in after if n > (s == top))
    for waste in range(first, min(most, room) + 1):
        for rest in grow(len(sizes), room - waste, (), spare, 1, 0, after is not None and waste == first):
            line = dict(rest)
            line[top] = line.get(top, 0) + 1
            sums.clear()
            yield tuple(sorted(line.items(), reverse=True))


class _Open:
    """A node of the search: fillings still to try, the present one, and how often it may be used at the next try."""

    def __init__(self, choices: Iterator[tuple[tuple[int, int], ...]]):
        self.choices, self.filling, self.left, self.line = choices, (), 0, None


def plan_sequences(counts: dict[int, int], capacity: int = CAPACITY, nodes: int = 20_000) -> list[Line]:
    """The best plan found by branch and bound over bin completions, starting from the plan of a narrow search.

    A node takes an undominated filling around the largest length as often as its lengths last, then less and less
    often; while that length is left, fillings in front of it are not taken again. ``nodes`` bounds the search, and 50
    times as many lengths tried in fillings; neither bounds the pieces: every piece is in the plan, and a search that
    ends within the bounds has found the fewest sequences.
    """
    bound = lower_bound(counts, capacity)
    best = _first_plan(counts, capacity, nodes)
    best_n = sum(line.times for line in best)
    total = sum(k * v for k, v in counts.items())
    stock, tries = _Stock(counts), [50 * nodes]
    used = waste = spent = 0
    # A plan with one sequence less wastes this much.
    most = (best_n - 1) * capacity - total
    open_ = [_Open(fillings(stock, capacity, most, None, tries))] if best_n > bound and stock.sizes else []
    while open_ and spent < nodes and tries[0] > 0:
        spent += 1
        node = open_[-1]
        if node.line:
            stock.put(*node.line)
            used -= node.line.times
            waste -= node.line.times * (capacity - _used(node.line.filling))
            node.line = None
        if not node.left:
            node.filling = next(node.choices, None)
            if node.filling is None:
                open_.pop()
                continue
            node.left = min(stock.n[size] // n for size, n in node.filling)
        lost, most = capacity - _used(node.filling), (best_n - 1) * capacity - total - waste
        if lost > most:
            # Those that follow waste no less.
            open_.pop()
            continue
        times = min(node.left, most // lost) if lost else node.left
        node.line, node.left = Line(node.filling, times), times - 1
        top = stock.sizes[-1]
        stock.take(node.filling, times)
        used, waste = used + times, waste + times * lost
        if stock.sizes:
            after = node.filling if top == stock.sizes[-1] else None
            open_.append(_Open(fillings(stock, capacity, most - times * lost, after, tries)))
        elif used < best_n:
            best, best_n = [n.line for n in open_], used
            if best_n == bound:
                break
    return best


def places(plan: list[Line]) -> dict[str, np.ndarray]:
    """The plan by length: for each length, runs of places that its pieces take in the order of their numbers."""
    size, first, n, each, offset = [], [], [], [], []
    base = 0
    for line in plan:
        at = 0
        for s, k in line.filling:
            size.append(s)
            first.append(base)
            n.append(line.times * k)
            each.append(k)
            offset.append(at)
            at += s * k
        base += line.times
    cols = {k: np.array(v, np.int64) for k, v in (("size", size), ("first", first), ("n", n), ("each", each), ("offset", offset))}
    order = np.argsort(cols["size"], kind="stable")
    cols = {k: v[order] for k, v in cols.items()}
    before = np.cumsum(cols["n"]) - cols["n"]
    start = before - np.repeat(before[np.unique(cols["size"], return_index=True)[1]], np.unique(cols["size"], return_counts=True)[1]) if len(before) else before
    return cols | {"start": start}


def _cut(capacity: int, path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            for i, j in pieces(text_bytes(batch.column(1))[1], 2 << 20):
                every, bounds, *_ = enc.encode(batch.column(1).slice(i, j - i))
                counts = np.diff(bounds) + 1
                ids = np.full(int(counts.sum()), END, "<u4")
                last = np.cumsum(counts) - 1
                rest = np.ones(len(ids), bool)
                rest[last] = False
                ids[rest] = every
                raw = memoryview(ids.tobytes())
                n = -(-counts // capacity)
                doc = np.repeat(np.arange(j - i), n)
                piece = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
                start = piece * capacity
                length = np.minimum(capacity, counts[doc] - start)
                at = (np.cumsum(counts) - counts)[doc] + start
                crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(at.tolist(), (at + length).tolist())]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, j - i).take(pa.array(doc)), pa.array(piece, pa.int32()), pa.array(start), pa.array(length), pa.array(crc, pa.int64())],
                    ["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return run


def _seat(cols: dict[str, np.ndarray]):
    keys = cols["size"] * (1 << 45) + cols["start"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size, rank = (b.column(i).to_numpy(zero_copy_only=False) for i in (3, 5))
            i = np.searchsorted(keys, size * (1 << 45) + rank, "right") - 1
            spot = rank - cols["start"][i]
            seq = cols["first"][i] + spot // cols["each"][i]
            offset = cols["offset"][i] + spot % cols["each"][i] * size
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(seq), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, nodes: int = 20_000) -> DataFrame:
    """``(doc_id, piece, start, length, ids_crc32, sequence_id, offset)``: a row for each piece of each document.

    A document is its ids and an end token, so null and empty texts are pieces of one token. Rows that repeat a doc_id
    are packed once each. Columns other than doc_id and text are not looked at. An empty table gives an empty result.
    Only the histogram of lengths, at most ``capacity`` counts, comes to the driver.
    """
    importable(docs.sparkSession)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    cut = materialize(base.transform(in_arrow, _cut(capacity, path), "doc_id long, piece int, start long, length long, ids_crc32 long"), "pieces")
    counts = {r[0]: r[1] for r in cut.groupBy("length").count().collect()}
    cols = places(plan_sequences(counts, capacity, nodes))
    ranked = dense_rank_within(cut, ["length"], "doc_id", "rank", order=["piece"])
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank").transform(in_arrow, _seat(cols), schema)


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))


def pack_kept(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the pieces of the documents that are left, in sequences."""
    return pack(docs)
