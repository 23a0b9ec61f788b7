"""Removal of long repeated substrings with a sparse suffix array that is sorted in range buckets.

Two equal windows of ``WIDTH`` bytes hold equal anchors: the ``GRAM``-byte token of a window whose fingerprint is the
smallest, leftmost among equals. Consecutive windows share their anchor, so a text falls into *runs* of windows with
one anchor each, about one in thirty bytes. Windows of different runs can be equal only if their anchors' tokens are.

1. Runs of a batch that are equal leave only the earliest; all the others are repeats already. This is the
   pre-aggregation that keeps a hot passage from reaching one task.
2. Runs meet by their token's fingerprint. Tokens that occur once in the corpus are left out, since their runs hold no
   repeated window, and of equal runs only the earliest goes on, so a hot passage is sorted once. Runs count as equal
   here and in 1 if their tokens' fingerprints, another fingerprint of all their bytes, and their lengths agree.
3. The suffixes at the remaining anchors, with the text before them as far as their windows reach, are range
   partitioned by their leading bytes between sampled splitters; there are as many ranges as the counted suffixes ask
   for. Each bucket sorts its suffixes by multikey quicksort over eight-byte characters. Equal neighbours are repeats
   but for the earliest; runs that share their token but differ are compared by how far they agree to the left and to
   the right of the anchor, byte by byte.
4. Runs of a token that may lie on both sides of a splitter are compared across the boundary, by their windows.

Records travel packed in blobs by a part of their key; a task reads its keys in order, some at a time, so its memory
follows the size of a key and not that of its partition.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, in_arrow, row_keys, set_aside
from exemplar.llm.textbytes import CHUNK, U, Prefix, mix, pieces, random_words, ranges, text_bytes
from exemplar.storage import importable, materialize, n_shuffle, release

WIDTH, GRAM = 100, 40
#: Bytes of text whose runs are compared and sent on at a time.
FLUSH = 12 << 20
#: Bytes of records that a task gathers from whole keys before it works on them, and suffixes of one range.
HELD, SUFFIXES = 4 << 20, 60_000
_OTHER = random_words(256, 23)
_RUN = np.dtype([("g", "<u8"), ("c", "<u8"), ("doc", "<i8"), ("start", "<u4"), ("n", "u1"), ("at", "u1")])
_WINDOW = np.dtype([("f1", "<u8"), ("f2", "<u8"), ("doc", "<i8"), ("start", "<i8")])
_PLACE = np.dtype([("doc", "<i8"), ("start", "<i8"), ("end", "<i8")])
_SPAN = np.dtype([("start", "<i8"), ("end", "<i8")])


def runs_of(data: np.ndarray, bounds: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, ...]:
    """Of some texts: each run's text, first window, number of windows, place of its anchor from there, the token's
    fingerprint, and another fingerprint of the bytes that its windows cover."""
    span = width - gram + 1
    p, q = Prefix(data), Prefix(data, letters=_OTHER)
    size = len(data)
    if size < width:
        empty = np.zeros(0, np.int64)
        return (empty,) * 4 + (np.zeros(0, np.uint64),) * 2
    at = np.arange(size - gram + 1)
    key = mix(p.of(at, at + gram))
    fingerprint = key
    bits = max(1, int(size).bit_length())
    key = (key >> U(bits)) << U(bits) | at.astype(np.uint64)
    # Minimum over the next ``span`` tokens by doubling.
    low, step = key, 1
    while step * 2 <= span:
        low = np.minimum(low[:-step], low[step:])
        step *= 2
    low = np.minimum(low[: size - width + 1], low[span - step : span - step + size - width + 1])
    anchor = (low & U((1 << bits) - 1)).astype(np.int64)
    doc = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))[: size - width + 1]
    whole = np.arange(size - width + 1) + width <= bounds[doc + 1]
    first = np.ones(len(anchor), bool)
    first[1:] = (anchor[1:] != anchor[:-1]) | (whole[1:] != whole[:-1]) | (doc[1:] != doc[:-1])
    starts = np.flatnonzero(first)
    ends = np.append(starts[1:], len(anchor))
    keep = whole[starts]
    starts, ends = starts[keep], ends[keep]
    a = anchor[starts]
    return doc[starts], starts - bounds[doc[starts]], ends - starts, a - starts, fingerprint[a], q.of(starts, ends - 1 + width)


def _long_pieces(bounds: np.ndarray, width: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Byte ranges ``(bounds of texts, first text)`` of bounded size; a longer text is cut with overlapping windows."""
    for i, j in pieces(bounds):
        if bounds[j] - bounds[i] <= 2 * CHUNK:
            yield bounds[i : j + 1], np.arange(i, j)
        else:
            for a in range(int(bounds[i]), int(bounds[j]), CHUNK):
                yield np.array([a, min(a + CHUNK + width - 1, bounds[j])]), np.array([i])


def _earliest(runs: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Of equal runs the one at the earliest place, and the places of the others; a repeated row is the same place."""
    order = np.lexsort((runs["start"], runs["doc"], runs["n"], runs["at"], runs["c"], runs["g"]))
    runs = runs[order]
    same = np.zeros(len(runs), bool)
    x, y = runs[1:], runs[:-1]
    same[1:] = (x["g"] == y["g"]) & (x["c"] == y["c"]) & (x["n"] == y["n"]) & (x["at"] == y["at"])
    lead = runs[np.maximum.accumulate(np.where(same, 0, np.arange(len(runs))))] if len(runs) else runs
    later = runs[same & ((runs["doc"] != lead["doc"]) | (runs["start"] != lead["start"]))]
    gone = np.zeros(len(later), _PLACE)
    gone["doc"], gone["start"] = later["doc"], later["start"]
    gone["end"] = gone["start"] + later["n"].astype(np.int64) - 1 + width
    return runs[~same], _merged(gone)


def _anchors(width: int, gram: int, buckets: int, parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, held = [], 0
        for batch in batches:
            data, bounds = text_bytes(batch.column(1))
            ids = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            for own, texts in _long_pieces(bounds, width):
                doc, start, *rest = runs_of(data[own[0] : own[-1]], own - own[0], width, gram)
                found.append((ids[texts[doc]], start + (own[:-1] - bounds[texts])[doc], *rest))
                held += int(own[-1] - own[0])
                if held > FLUSH:
                    yield packed(found)
                    found, held = [], 0
        if found:
            yield packed(found)

    def packed(found: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
        doc, start, n, at, g, c = (np.concatenate(x) for x in zip(*found))
        out = np.zeros(len(doc), _RUN)
        out["g"], out["c"], out["doc"], out["start"], out["n"], out["at"] = g, c, doc, start, n, at
        out, gone = _earliest(out, width)
        part = (out["g"] >> U(20)) % U(buckets)
        by = np.argsort(part, kind="stable")
        out, part = out[by], part[by]
        cuts = np.append(np.flatnonzero(np.diff(part, prepend=part[:1] - 1) if len(part) else part), len(part))
        rows = [("run", int(part[a]), out[a:b].tobytes()) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist())]
        rows += _parts("gone", gone, mix(gone["doc"].astype(np.uint64)), parts)
        return _packed_rows(rows)

    return run


def _merged(places: np.ndarray) -> np.ndarray:
    """Places sorted by document and start, overlapping ones as one."""
    if not len(places):
        return places
    places = places[np.lexsort((places["start"], places["doc"]))]
    doc, start, end = places["doc"], places["start"], places["end"]
    # Spans of one document follow each other; lift each document above all ends of the one before.
    reach = int(end.max()) + 1
    rank = np.cumsum(np.diff(doc, prepend=doc[0]) != 0)
    far = np.maximum.accumulate(end + rank * reach)
    fresh = np.ones(len(doc), bool)
    fresh[1:] = start[1:] + rank[1:] * reach > far[:-1]
    at = np.flatnonzero(fresh)
    out = places[at]
    out["end"] = (far - rank * reach)[np.append(at[1:], len(doc)) - 1]
    return out


def _whole_keys(batches: Iterator[pa.RecordBatch], kind: np.dtype) -> Iterator[np.ndarray]:
    """The records of rows ``(key, data)`` sorted by key: some whole keys at a time, of ``HELD`` bytes or one key more."""
    held, size, last = [], 0, None
    for batch in batches:
        for key, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if key != last and size > HELD:
                yield np.frombuffer(b"".join(held), kind)
                held, size = [], 0
            held.append(blob)
            size += len(blob)
            last = key
    if held:
        yield np.frombuffer(b"".join(held), kind)


def _packed_rows(rows: list[tuple[str, int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.string(), pa.int64(), pa.binary()))], ["kind", "key", "data"])


def _shared(width: int, parts: int):
    """Runs whose token more than one distinct run of the corpus has, and the places of those equal to an earlier one,
    packed by a part of their document's hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for runs in _whole_keys(batches, _RUN):
            runs, gone = _earliest(runs, width)
            g = runs["g"]
            twin = np.zeros(len(g), bool)
            twin[1:] = g[1:] == g[:-1]
            twin[:-1] |= g[1:] == g[:-1]
            runs = runs[twin]
            rows = _parts("run", runs, mix(runs["doc"].astype(np.uint64)), parts) + _parts("gone", gone, mix(gone["doc"].astype(np.uint64)), parts)
            if rows:
                yield _packed_rows(rows)

    return run


def _of_documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Packed runs, by document."""
    for runs in _whole_keys(batches, _RUN):
        runs = runs[np.argsort(runs["doc"], kind="stable")]
        cuts = np.append(np.flatnonzero(np.append(True, runs["doc"][1:] != runs["doc"][:-1])), len(runs)).tolist()
        data = [runs[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:])]
        yield pa.RecordBatch.from_arrays([pa.array(runs["doc"][cuts[:-1]], pa.int64()), pa.array(data, pa.binary())], ["doc_id", "runs"])


def _suffixes(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = text_bytes(batch.column(1))
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for i, blob in enumerate(batch.column(2)):
                own = np.frombuffer(blob.as_buffer(), _RUN)
                text = data[bounds[i] : bounds[i + 1]].tobytes()
                start = own["start"].astype(np.int64)
                starts, ats = start.tolist(), own["at"].tolist()
                ends = (start + own["n"] - 1 + width).tolist()
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([text[s + a : e] for s, a, e in zip(starts, ats, ends)], pa.binary()),
                        pa.array([text[s : s + a] for s, a in zip(starts, ats)], pa.binary()),
                        pa.array(np.full(len(own), ids[i]), pa.int64()),
                        pa.array(start),
                        pa.array(own["n"].astype(np.int16)),
                    ],
                    ["suffix", "left", "doc_id", "start", "n"],
                )

    def grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for b in run(batches):
            held.append(b)
            rows += b.num_rows
            if rows > 20_000:
                yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held, rows = [], 0
        if rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    return grouped


def matrix(column: pa.Array, size: int, right: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Byte strings as the rows of a matrix of ``size`` columns, padded with 0 (before them if ``right``)."""
    data, bounds = text_bytes(column)
    n = np.minimum(np.diff(bounds), size)
    out = np.zeros((len(n), size), np.uint8)
    flat = out.ravel()
    # The places of a few thousand rows at a time: each byte's is a number of eight.
    for a in range(0, len(n), 4096):
        own, base = n[a : a + 4096], np.arange(a, min(a + 4096, len(n))) * size
        if right:
            flat[ranges(base + size - own, own)] = data[ranges(bounds[a + 1 : a + 4097] - own, own)]
        else:
            flat[ranges(base, own)] = data[ranges(bounds[a : a + 4096][: len(own)], own)]
    return out, n


def multikey_sort(rows: np.ndarray, sizes: np.ndarray, small: int = 24) -> tuple[np.ndarray, np.ndarray]:
    """Order of byte strings, and for each place in it whether the string equals the one before.

    Multikey quicksort over eight-byte characters: each group of strings that agree so far is parted in three around
    the middle one of three of its characters; those equal to it go on with their next character. All groups are
    parted at the same time. Groups of at most ``small`` strings are sorted outright, one character after another. The
    length is the last character, so a string comes before its extensions.
    """
    n, width = rows.shape
    depth = -(-width // 8) + 1
    chars = np.zeros((n, depth), np.uint64)
    padded = np.zeros((n, 8 * (depth - 1)), np.uint8)
    padded[:, :width] = rows
    chars[:, :-1] = padded.view(">u8")
    chars[:, -1] = sizes
    del padded
    order, tied = np.arange(n), np.zeros(n, bool)
    start, size, at = np.zeros(1, np.int64), np.array([n]), np.zeros(1, np.int64)
    left = []  # small groups: start, size, character
    while len(start):
        done = at == depth
        tied[ranges(start[done] + 1, size[done] - 1)] = True
        few = ~done & (size <= small)
        left.append((start[few & (size > 1)], size[few & (size > 1)], at[few & (size > 1)]))
        on = ~done & ~few
        start, size, at = start[on], size[on], at[on]
        if not len(start):
            break
        place, group = ranges(start, size), np.repeat(np.arange(len(start)), size)
        own = chars[order[place], at[group]]
        ends = np.cumsum(size)
        a, b, c = own[ends - size], own[ends - size + size // 2], own[ends - 1]
        pivot = np.maximum(np.minimum(a, b), np.minimum(np.maximum(a, b), c))[group]
        side = group * 3 + (own >= pivot) + (own > pivot)
        counts = np.bincount(side, minlength=3 * len(start))
        order[place] = order[place][np.argsort(side, kind="stable")]
        first = np.cumsum(counts) - counts
        first += np.repeat(start - (ends - size), 3)
        at = np.repeat(at, 3)
        at[1::3] += 1
        start, size, at = first[counts > 0], counts[counts > 0], at[counts > 0]
    start, size, at = (np.concatenate(x) for x in zip(*left)) if left else (start, size, at)
    by = np.argsort(start)
    start, size, at = start[by], size[by], at[by]
    place, at = ranges(start, size), np.repeat(at, size)
    group = np.repeat(np.arange(len(start)), size)
    while len(place):
        own = chars[order[place], at]
        by = np.lexsort((own, group))
        order[place] = order[place][by]
        own = own[by]
        same = np.zeros(len(place), bool)
        same[1:] = (group[1:] == group[:-1]) & (own[1:] == own[:-1])
        at = at + 1
        end = same & (at == depth)
        tied[place[end]] = True
        near = same & ~end
        near[:-1] |= near[1:]
        group = np.cumsum(~same)[near]
        place, at = place[near], at[near]
    return order, tied


def _agree(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Number of leading columns in which two matrices agree, row by row."""
    unlike = a != b
    return np.where(unlike.any(axis=1), unlike.argmax(axis=1), a.shape[1])


def _parts(kind: str, own: np.ndarray, key: np.ndarray, parts: int) -> list[tuple[str, int, bytes]]:
    """Records packed by a part of their key: as many rows as parts, however many records there are."""
    if not len(own):
        return []
    part = key % U(parts)
    by = np.argsort(part, kind="stable")
    own, part = own[by], part[by]
    cuts = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part))
    return [(kind, int(part[a]), own[a:b].tobytes()) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist())]


def _sorted_bucket(width: int, gram: int, parts: int, pairs_up_to: int = 6):
    """Sort one bucket of suffixes; rows ``gone`` are packed repeated spans, rows ``edge`` packed windows to compare
    across buckets; both by a part of the document's or the window's hash."""
    span = width - gram

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not sum(b.num_rows for b in held):
            return
        t = pa.Table.from_batches(held).combine_chunks()
        del held
        doc, start, n = (t.column(k).to_numpy().astype(np.int64) for k in (2, 3, 4))
        right, rn = matrix(t.column(0), width + span)
        left, ln = matrix(t.column(1), span, right=True)
        del t
        # The bytes after the anchor decide, then those before it.
        order, tied = multikey_sort(np.concatenate([right, left], axis=1), rn * 256 + ln)
        gone_doc, gone_start, gone_end = [], [], []

        def remove(i: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> None:
            """Windows ``lo`` to ``hi`` of run ``i`` (from its first one) are repeats."""
            gone_doc.append(doc[i])
            gone_start.append(start[i] + lo)
            gone_end.append(start[i] + hi + width)

        unit = np.cumsum(~tied) - 1
        by = np.lexsort((start[order], doc[order], unit))
        order = order[by]
        head = np.flatnonzero(~tied)
        lead = order[head][unit]
        later = tied & ((doc[order] != doc[lead]) | (start[order] != start[lead]))
        i = order[later]
        remove(i, np.zeros(len(i), np.int64), n[i] - 1)
        one = order[head]  # the earliest of each distinct run, still in suffix order
        # Runs that share their token stand together.
        token = np.ones(len(one), bool)
        token[1:] = (right[one[1:], :gram] != right[one[:-1], :gram]).any(axis=1)
        first = np.flatnonzero(token)
        count = np.diff(np.append(first, len(one)))
        at_edge = np.zeros(len(first), bool)
        at_edge[[0, -1]] = True
        for m in range(2, pairs_up_to + 1):
            members = one[first[count == m][:, None] + np.arange(m)]
            if not len(members):
                continue
            rank = np.lexsort((start[members], doc[members]), axis=1)
            members = np.take_along_axis(members, rank, axis=1)
            for y in range(1, m):
                for x in range(y):
                    i, j = members[:, x], members[:, y]
                    r = np.minimum(_agree(right[i], right[j]), np.minimum(rn[i], rn[j]))
                    s = np.minimum(_agree(left[i][:, ::-1], left[j][:, ::-1]), np.minimum(ln[i], ln[j]))
                    # A window that begins d bytes before the anchor needs d bytes there and width - d after it.
                    most, least = np.minimum(s, ln[j]), np.maximum(width - r, ln[j] - (n[j] - 1))
                    least = np.maximum(least, ln[i] - (n[i] - 1))
                    ok = (least <= most) & ((doc[i] != doc[j]) | (start[i] + ln[i] != start[j] + ln[j]))
                    remove(j[ok], (ln[j] - most)[ok], (ln[j] - least)[ok])
        wide = np.flatnonzero(count > pairs_up_to)
        edges = []
        for k in np.union1d(wide, np.flatnonzero(at_edge)):
            members = one[first[k] : first[k] + count[k]]
            d_doc, d_start, f1, f2 = _windows(members, right, left, ln, n, doc, start, width)
            o = np.lexsort((d_start, d_doc, f2, f1))
            same = np.zeros(len(o), bool)
            same[1:] = (f1[o[1:]] == f1[o[:-1]]) & (f2[o[1:]] == f2[o[:-1]])
            lead = o[np.maximum.accumulate(np.where(same, 0, np.arange(len(o))))]
            later = same & ((d_doc[o] != d_doc[lead]) | (d_start[o] != d_start[lead]))
            gone_doc.append(d_doc[o[later]])
            gone_start.append(d_start[o[later]])
            gone_end.append(d_start[o[later]] + width)
            if at_edge[k]:
                o = o[~same]
                own = np.zeros(len(o), _WINDOW)
                own["f1"], own["f2"], own["doc"], own["start"] = f1[o], f2[o], d_doc[o], d_start[o]
                edges.append(own)
        removed = np.zeros(sum(map(len, gone_doc)), _PLACE)
        removed["doc"], removed["start"], removed["end"] = np.concatenate(gone_doc), np.concatenate(gone_start), np.concatenate(gone_end)
        removed = _merged(removed)
        rows = _parts("gone", removed, mix(removed["doc"].astype(np.uint64)), parts)
        own = np.concatenate(edges)
        rows += _parts("edge", own, own["f1"] >> U(24), parts)
        yield _packed_rows(rows)

    return run


def _windows(members, right, left, ln, n, doc, start, width):
    """All windows of some runs: document, start and two fingerprints of their bytes."""
    out = []
    for c in range(0, len(members), 2048):
        i = members[c : c + 2048]
        text = np.concatenate([left[i], right[i]], axis=1)
        flat = text.ravel()
        p, q = Prefix(flat), Prefix(flat, letters=_OTHER)
        row = np.repeat(np.arange(len(i)), n[i])
        step = np.arange(len(row)) - np.repeat(np.cumsum(n[i]) - n[i], n[i])
        at = row * text.shape[1] + left.shape[1] - ln[i][row] + step
        out.append((doc[i][row], start[i][row] + step, p.of(at, at + width), q.of(at, at + width)))
    return tuple(np.concatenate(x) for x in zip(*out))


def _gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Packed places of all stages, by document and merged."""
    for own in _whole_keys(batches, _PLACE):
        own = _merged(own)
        cuts = np.append(np.flatnonzero(np.append(True, own["doc"][1:] != own["doc"][:-1])), len(own)).tolist()
        spans = np.zeros(len(own), _SPAN)
        spans["start"], spans["end"] = own["start"], own["end"]
        data = [spans[a:b].tobytes() for a, b in zip(cuts[:-1], cuts[1:])]
        yield pa.RecordBatch.from_arrays([pa.array(own["doc"][cuts[:-1]], pa.int64()), pa.array(data, pa.binary())], ["doc_id", "data"])


def _across(width: int, parts: int):
    """Windows of several buckets: the places of all but the earliest of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own in _whole_keys(batches, _WINDOW):
            own = own[np.lexsort((own["start"], own["doc"], own["f2"], own["f1"]))]
            same = np.zeros(len(own), bool)
            same[1:] = (own["f1"][1:] == own["f1"][:-1]) & (own["f2"][1:] == own["f2"][:-1])
            lead = np.maximum.accumulate(np.where(same, 0, np.arange(len(own))))
            later = own[same & ((own["doc"] != own["doc"][lead]) | (own["start"] != own["start"][lead]))]
            gone = np.zeros(len(later), _PLACE)
            gone["doc"], gone["start"], gone["end"] = later["doc"], later["start"], later["start"] + width
            gone = _merged(gone)
            rows = _parts("gone", gone, mix(gone["doc"].astype(np.uint64)), parts)
            if rows:
                yield _packed_rows(rows)

    return run


def _kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each text without its repeated spans."""
    kinds = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
    for batch in batches:
        data, bounds = text_bytes(batch.column(1))
        rest, spans, removed = [], [], []
        for i, blob in enumerate(batch.column(2).to_pylist()):
            text = data[bounds[i] : bounds[i + 1]]
            own = np.sort(np.frombuffer(blob or b"", _SPAN), order="start")
            if not len(own):
                rest.append(text.tobytes())
                spans.append([])
                removed.append(0)
                continue
            far = np.maximum.accumulate(own["end"])
            fresh = np.ones(len(own), bool)
            fresh[1:] = own["start"][1:] > far[:-1]
            at = np.flatnonzero(fresh)
            lo, hi = own["start"][at], far[np.append(at[1:], len(own)) - 1]
            kept_lo, kept_hi = np.concatenate([[0], hi]), np.concatenate([lo, [len(text)]])
            raw = text.tobytes()
            rest.append(b"".join(raw[a:b] for a, b in zip(kept_lo.tolist(), kept_hi.tolist())))
            spans.append([{"start": a, "end": b} for a, b in zip(lo.tolist(), hi.tolist())])
            removed.append(int((hi - lo).sum()))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array(np.diff(bounds), pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, kinds), pa.array(rest, pa.binary())],
            ["doc_id", "n_bytes", "n_removed", "spans", "kept"],
        )


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in _kept(batches):
        sums = pa.array([hashlib.sha256(x).hexdigest() for x in b.column(4).to_pylist()], pa.string())
        yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array([len(x) for x in b.column(3).to_pylist()], pa.int64()), sums], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def repeated_spans(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """``(doc_id, data)``: for each document with any, its packed spans of bytes that windows of ``width`` bytes cover
    which also start earlier.

    Earlier means a smaller doc_id, or an earlier start in the same document. Null texts count as empty.
    """
    spark = importable(docs.sparkSession)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    n = n_shuffle(spark)
    packed, parts = "kind string, key long, data binary", 2 * n

    def dealt(rows: DataFrame, kind: str) -> DataFrame:
        """Packed rows of a kind, each key in one task, its blobs next to each other."""
        return rows.where(F.col("kind") == kind).select("key", "data").repartition(n, "key").sortWithinPartitions("key")

    found = materialize(base.transform(in_arrow, _anchors(width, gram, 8 * n, parts), packed), "anchors")
    shared = materialize(dealt(found, "run").transform(in_arrow, _shared(width, parts), packed), "shared")
    per_doc = dealt(shared, "run").transform(in_arrow, _of_documents, "doc_id long, runs binary")
    shape = "suffix binary, left binary, doc_id long, start long, n short"
    records = materialize(base.join(per_doc, "doc_id").select("doc_id", "text", "runs").transform(in_arrow, _suffixes(width), shape), "suffixes")
    # A range holds a bounded number of suffixes, however many there are.
    bucketed = records.repartitionByRange(max(1, -(-records.count() // SUFFIXES)), "suffix", "left")
    result = materialize(bucketed.transform(in_arrow, _sorted_bucket(width, gram, parts), packed), "buckets")
    # Windows of tokens at a splitter: the earliest of each stays, from whichever bucket.
    crossed = dealt(result, "edge").transform(in_arrow, _across(width, parts), packed)
    gone = found.unionByName(shared).unionByName(result).unionByName(crossed)
    out = materialize(dealt(gone, "gone").transform(in_arrow, _gathered, "doc_id long, data binary"), "spans")
    release(found, shared, records, result)
    return out


def _joined(docs: DataFrame, width: int, gram: int) -> DataFrame:
    spans = repeated_spans(docs, width, gram).withColumnRenamed("data", "spans")
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return base.join(spans, "doc_id", "left").select("doc_id", "text", "spans")


def remove_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM) -> DataFrame:
    """``(doc_id, n_bytes, n_removed, spans array<struct<start,end>>, kept binary)`` for ``docs(doc_id, text)``.

    Spans are maximal removed runs of bytes, end exclusive. Null texts count as empty; rows that repeat a doc_id count
    as one place, so neither removes the other; columns other than doc_id and text are not looked at. An empty table
    gives an empty result.
    """
    return _joined(docs, width, gram).transform(in_arrow, _kept, "doc_id long, n_bytes long, n_removed long, spans array<struct<start:long,end:long>>, kept binary")


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(documents(spark, sf_dir), WIDTH, GRAM).transform(in_arrow, _digests, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def _whole_characters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts without their repeated spans, in one worker: a second one behind it would hold memory of its own."""
    for b in _kept(batches):
        kept = pa.array([x.decode("utf-8", "ignore") for x in b.column(4).to_pylist()], pa.string())
        yield pa.RecordBatch.from_arrays([b.column(0), kept], ["doc_id", "text"])


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: texts without their repeated spans; a character cut in two goes with the span.

    Each row comes out once. Rows are told apart by :func:`row_keys`: those that repeat an id lose what an earlier one
    has, and those with a null id count as later than all with one.
    """
    docs, back = set_aside(docs)
    keyed = row_keys(docs)
    texts = keyed.select(F.col("_row").alias("doc_id"), "text")
    kept = _joined(texts, WIDTH, GRAM).transform(in_arrow, _whole_characters, "_key long, _text string")
    out = keyed.drop("text", "n_chars").join(kept, F.col("_row") == F.col("_key"))
    return out.withColumn("text", F.col("_text")).withColumn("n_chars", F.length("_text").cast("long")).select(*back)
