"""Word-piece counts by a longest-match automaton.

The vocabulary is a trie whose nodes carry a failure link and the number of pieces that are popped when it is taken.
Reading a letter either goes down the trie or follows failure links, adding their popped pieces, until it can go down;
no piece is built and no letter is read twice, so the count is linear in the word. Each distinct word of a batch is
counted once, and all distinct words move through the automaton together, one letter at a time.
"""

from __future__ import annotations

import json
from collections import deque
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, in_arrow
from exemplar.llm.textbytes import SPACE, pieces, text_bytes
from exemplar.llm.wordbpe import vocabulary_path
from exemplar.storage import importable

#: Byte that stands for the end of a word; no UTF-8 text holds it.
END = 255


class Automaton:
    """Trie over ``pieces`` (byte strings) with failure links and popped counts."""

    def __init__(self, pieces: list[bytes]):
        child: list[dict[int, int]] = [{}]
        is_piece, depth = [False], [0]
        for p in pieces:
            node = 0
            for c in p:
                nxt = child[node].get(c)
                if nxt is None:
                    nxt = child[node][c] = len(child)
                    child.append({})
                    is_piece.append(False)
                    depth.append(depth[node] + 1)
                node = nxt
            if node:
                is_piece[node] = True
        n = len(child)
        # fail: where matching goes on after the longest piece is popped; pops: how many pieces that takes. -1: no way.
        fail, pops = [-1] * n, [0] * n
        queue = deque((0, c, v) for c, v in child[0].items())
        while queue:
            parent, c, node = queue.popleft()
            if is_piece[node]:
                fail[node], pops[node] = 0, 1
            else:
                at, taken = fail[parent], pops[parent]
                while at >= 0 and c not in child[at]:
                    taken += pops[at]
                    at = fail[at]
                if at >= 0:
                    fail[node], pops[node] = child[at][c], taken
            queue.extend((node, d, v) for d, v in child[node].items())
        keys = np.array([u * 256 + c for u in range(n) for c in child[u]], np.int64)
        ends = np.array([v for u in range(n) for v in child[u].values()], np.int64)
        order = np.argsort(keys)
        self.keys, self.ends = keys[order], ends[order]
        self.fail, self.pops = np.array(fail, np.int64), np.array(pops, np.int64)

    def _down(self, node: np.ndarray, c: np.ndarray) -> np.ndarray:
        key = node * 256 + c
        i = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[i] == key, self.ends[i], -1) if len(self.keys) else np.full(len(key), -1)

    def counts(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Pieces of each word ``data[start:end]`` with its end mark; 1 for a word that no pieces make up."""
        order = np.argsort(starts - ends, kind="stable")  # longest first
        length = (ends - starts)[order]
        state = np.zeros(len(order), np.int64)
        total = np.zeros(len(order), np.int64)
        lost = np.zeros(len(order), bool)

        def step(rows: np.ndarray, letters: np.ndarray) -> None:
            while len(rows):
                to = self._down(state[rows], letters)
                ok = to >= 0
                state[rows[ok]] = to[ok]
                rows, letters = rows[~ok], letters[~ok]
                total[rows] += self.pops[state[rows]]
                back = self.fail[state[rows]]
                lost[rows[back < 0]] = True
                rows, letters, back = rows[back >= 0], letters[back >= 0], back[back >= 0]
                state[rows] = back

        for j in range(int(length[0]) if len(length) else 0):
            live = np.flatnonzero(~lost[: int(np.searchsorted(-length, -j, "left"))])
            step(live, data[starts[order[live]] + j].astype(np.int64))
        live = np.flatnonzero(~lost & (length > 0))
        step(live, np.full(len(live), END, np.int64))
        # What is still in the trie after the mark is popped to the end.
        rest = np.flatnonzero(~lost & (length > 0))
        while len(rest):
            total[rest] += self.pops[state[rest]]
            back = self.fail[state[rest]]
            lost[rest[back < 0]] = True
            state[rest[back >= 0]] = back[back >= 0]
            rest = rest[back > 0]
        out = np.empty(len(order), np.int64)
        out[order] = np.where(length == 0, 0, np.where(lost, 1, total))
        return out


def vocabulary(path: str | None = None) -> list[bytes]:
    """Pieces of a tokenizer file as bytes; those that end a word carry the end mark."""
    from tokenizers.pre_tokenizers import ByteLevel

    with open(path or vocabulary_path(), encoding="utf-8") as f:
        names = json.load(f)["model"]["vocab"]
    show = ByteLevel(add_prefix_space=False, use_regex=False)
    byte_of = {}
    for low in range(0x80):
        byte_of[show.pre_tokenize_str(chr(low))[0][0]] = low
    for code in range(0x80, 0x110000, 1):
        if code >= 0x800 and code % 0x40 and code > 0x900:
            continue
        if 0xD800 <= code < 0xE000:
            continue
        raw = chr(code).encode()
        for c, b in zip(show.pre_tokenize_str(chr(code))[0][0], raw):
            byte_of[c] = b
    out = []
    for name in names:
        body, end = (name[:-4], bytes([END])) if name.endswith("</w>") and len(name) > 4 else (name, b"")
        if all(c in byte_of for c in body):
            out.append(bytes(byte_of[c] for c in body) + end)
    return out


@lru_cache(maxsize=2)
def automaton(path: str | None = None) -> Automaton:
    return Automaton(vocabulary(path))


def _counted(path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = automaton(path)
        for batch in batches:
            data, bounds = text_bytes(batch.column(1))
            for i, j in pieces(bounds, 2 << 20):
                own, at = data[bounds[i] : bounds[j]], bounds[i : j + 1] - bounds[i]
                upper = (own >= 65) & (own < 91)
                own = np.where(upper, own + np.uint8(32), own)
                gap = SPACE[own]
                own[gap] = 32
                cut = np.zeros(len(own) + 1, bool)
                cut[1:] = gap
                cut[at] = True
                starts = np.flatnonzero(cut)
                if len(own):
                    flat = pa.Array.from_buffers(pa.large_binary(), len(starts) - 1, [None, pa.py_buffer(starts.astype(np.int64)), pa.py_buffer(own)])
                    coded = pc.dictionary_encode(flat)
                    words, w = text_bytes(coded.dictionary)
                    ends = w[1:] - (words[w[1:] - 1] == 32)
                    counts = auto.counts(words, w[:-1], ends)[coded.indices.to_numpy(zero_copy_only=False)]
                    is_word = (ends > w[:-1])[coded.indices.to_numpy(zero_copy_only=False)]
                    sums = np.concatenate([[0], np.cumsum(counts)])
                    seen = np.concatenate([[0], np.cumsum(is_word)])
                    spot = np.searchsorted(starts[:-1], at)
                    n, k = np.diff(sums[spot]), np.diff(seen[spot])
                else:
                    n = k = np.zeros(j - i, np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(k, pa.int64()), pa.array(n, pa.int64())], ["doc_id", "n_words", "n_pieces"])

    return run


def count_pieces(docs: DataFrame, path: str | None = None) -> DataFrame:
    """``(doc_id, n_words, n_pieces)``: greedy longest-match pieces of all words of whole texts.

    Words are runs of anything but blank and tab to carriage return, A-Z taken as a-z. A word that the vocabulary cannot
    make up is one unknown piece. Null and empty texts have none; repeated rows are counted each; columns other than
    doc_id and text are not looked at. Narrow: no shuffle.
    """
    importable(docs.sparkSession)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return base.transform(in_arrow, _counted(path), "doc_id long, n_words long, n_pieces long")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_pieces(documents(spark, sf_dir))
