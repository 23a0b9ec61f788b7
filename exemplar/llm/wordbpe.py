"""Exact BPE ids of whole texts at the speed of a dictionary look-up.

The tokenizer never merges across white space, and its normaliser works within white-space-free runs. So a text is cut
after every blank or line break and between a letter and a mark of punctuation, each distinct piece of a batch is
encoded once, and the ids of the text are gathered from the ids of its pieces. Pieces of plain Latin letters are single
words of the model: they are folded to lower case and merged together in one call, with a line feed in place of the mark
at the end of a word. All others go to the library as they are.

Pieces longer than ``LONG`` bytes may hold unsplit text that the model would take whole. They are encoded by tree
concatenation: halves are encoded on their own, down to leaves, all leaves at the same time, then windows around each join are encoded again and
grown until they begin with a token of the left half and end with a token of the right half. Encoding is decided by
neighbouring tokens alone: a sequence is the encoding of its text if every two neighbours are, and each pair of
neighbours of the joined sequence then lies in an encoding of the left half, of the window or of the right half.
"""

from __future__ import annotations

import json
from functools import lru_cache
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from exemplar.llm.textbytes import SPACE, ranges, text_bytes

VOCABULARY = "word_bpe_49k.json"
LONG, LEAF, WINDOW = 1024, 256, 32
#: Distinct pieces other than plain words whose ids a worker keeps between batches.
KEPT = 50_000
_UPPER, _LETTER = np.zeros(256, bool), np.zeros(256, bool)
_UPPER[65:91] = True
_LETTER[65:91] = _LETTER[97:123] = True
#: Marks that may be cut from the letter before them: no part of a special token, no apostrophe.
_MARK = np.zeros(256, bool)
_MARK[[ord(c) for c in ".,;:!?*#$%&)"]] = True


def vocabulary_path(name: str = VOCABULARY) -> str:
    from exemplar import _tokenizer_assets

    return _tokenizer_assets.path(name)


def halves(n: int, most: int) -> list[tuple[int, int]]:
    """``0..n`` cut in halves again and again until none is longer than ``most``."""
    spans = [(0, n)]
    while spans[0][1] - spans[0][0] > most:
        spans = [x for a, b in spans for x in ((a, (a + b) // 2), ((a + b) // 2, b))]
    return spans


class Pool(NamedTuple):
    """Ids of distinct pieces, one after another, and the number of each piece's."""

    ids: np.ndarray
    sizes: np.ndarray


class Leaf(NamedTuple):
    """A stretch of text: its first and last piece as bytes and the ids between them; None: it is one piece."""

    head: bytes
    ids: np.ndarray | None
    tail: bytes


class Encoder:
    """Ids of pieces of text under the tokenizer file at ``path``."""

    def __init__(self, path: str | None = None, long: int = LONG, leaf: int = LEAF):
        from tokenizers import Tokenizer

        path = path or vocabulary_path()
        self.tok, self.long, self.leaf, self.path = Tokenizer.from_file(path), long, leaf, path
        self._bare: dict[bool, object] = {}
        self._merger = None
        self.kept: dict[bytes, np.ndarray] = {}
        names = self.tok.get_vocab(with_added_tokens=True)
        self.names = [""] * (max(names.values()) + 1)
        for name, i in names.items():
            self.names[i] = name
        self.special = tuple(t.content for t in self.tok.get_added_tokens_decoder().values())

    def bare(self, ends: bool):
        """The merges alone, for byte-level text that ends a word or goes on: without the mark of a word's end."""
        if ends not in self._bare:
            from tokenizers import Tokenizer
            from tokenizers.models import BPE

            if ends:
                self._bare[True] = Tokenizer(self.tok.model)
            else:
                with open(self.path, encoding="utf-8") as f:
                    model = json.load(f)["model"]
                merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
                self._bare[False] = Tokenizer(BPE(vocab=model["vocab"], merges=merges))
        return self._bare[ends]

    def _model(self, texts: list[str], ends: list[bool]) -> list[list[int]]:
        """Ids of byte-level texts; those that end a word carry its mark. The library works on all texts of a call at
        the same time, by a pool of threads outside the interpreter."""
        out: list[list[int]] = [[] for _ in texts]
        for last in set(ends):
            chosen = [i for i, e in enumerate(ends) if e == last and texts[i]]
            for i, e in zip(chosen, self.bare(last).encode_batch_fast([texts[i] for i in chosen], add_special_tokens=False)):
                out[i] = e.ids
        return out

    def tree(self, text: str) -> list[int]:
        """Ids of one unsplit byte-level text by tree concatenation."""
        n = len(text)
        spans = halves(n, self.leaf)
        parts = self._model([text[a:b] for a, b in spans], [b == n for _, b in spans])
        while len(parts) > 1:
            joined, covered = [], []
            for i in range(0, len(parts) - 1, 2):
                joined.append(self._join(text, parts[i], parts[i + 1], spans[i], spans[i + 1]))
                covered.append((spans[i][0], spans[i + 1][1]))
            if len(parts) % 2:
                joined.append(parts[-1])
                covered.append(spans[-1])
            parts, spans = joined, covered
        return parts[0]

    def _length(self, i: int) -> int:
        name = self.names[i]
        return len(name) - 4 if name.endswith("</w>") and len(name) > 4 else len(name)

    def _join(self, text: str, left: list[int], right: list[int], a: tuple[int, int], b: tuple[int, int]) -> list[int]:
        size = WINDOW
        while True:
            lo, x = a[1], len(left)
            while x > 0 and a[1] - lo < size:
                x -= 1
                lo -= self._length(left[x])
            hi, y = b[0], 0
            while y < len(right) and hi - b[0] < size:
                hi += self._length(right[y])
                y += 1
            ends = hi == len(text)
            new = self._model([text[lo:hi]], [ends])[0]
            begins = x == 0 or new[0] == left[x]
            finishes = y == len(right) or new[-1] == right[y - 1]
            if begins and finishes:
                return left[:x] + new + right[y:]
            size *= 2

    def long_piece(self, piece: str) -> list[int]:
        """A long piece: its pre-tokens as the library cuts them, each by tree concatenation where it is long."""
        if any(s in piece for s in self.special):
            return self.tok.encode(piece, add_special_tokens=False).ids
        out: list[int] = []
        for token, _ in self.tok.pre_tokenizer.pre_tokenize_str(self.tok.normalizer.normalize_str(piece)):
            out += self.tree(token) if len(token) > self.leaf else [t.id for t in self.tok.model.tokenize(token)]
        return out

    @property
    def merger(self):
        """The merges over bytes with a line feed as the end of a word; its ids in the vocabulary, -1 for the line feed."""
        if self._merger is None:
            import tiktoken
            from tokenizers.pre_tokenizers import ByteLevel

            with open(self.path, encoding="utf-8") as f:
                model = json.load(f)["model"]
            byte_of = {}
            for b in range(256):
                if b < 128:
                    byte_of[ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str(chr(b))[0][0]] = b
                elif 0xC2 <= b < 0xE0:
                    for low in range(0x80, 0xC0):
                        shown = ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str(bytes([b, low]).decode())[0][0]
                        byte_of[shown[0]], byte_of[shown[1]] = b, low
            known, spell = set(byte_of), {}
            for name, i in model["vocab"].items():
                body, end = (name[:-4], b"\n") if name.endswith("</w>") and len(name) > 4 else (name, b"")
                if set(body) <= known and "\n" not in (raw := bytes(byte_of[c] for c in body)).decode("latin-1"):
                    spell[raw + end] = i
            order = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
            rank = {x + y: k for k, (x, y) in enumerate(order)}
            single = [t for t, i in spell.items() if len(t) == 1 or len(t) == 2 and t[1:] == b"\n"]
            # Bytes, then bytes at the end of a word, then the merges in their order.
            ranks = {bytes([b]): b for b in range(256)}
            for t in sorted(single):
                if len(t) == 2:
                    ranks[t] = 256 + t[0]
            names = {i: n for n, i in model["vocab"].items()}
            for t, i in spell.items():
                if t not in ranks and names[i] in rank:
                    ranks[t] = 1000 + rank[names[i]]
            back = np.full(1000 + len(order), -1, np.int64)
            for t, r in ranks.items():
                back[r] = spell.get(t, -1)
            last = np.zeros(len(back), bool)
            last[[r for t, r in ranks.items() if t.endswith(b"\n")]] = True
            core = tiktoken.Encoding("merges", pat_str="[^\\n]*\\n", mergeable_ranks=ranks, special_tokens={})
            self._merger = core, back, last
        return self._merger

    def plain(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of words of plain lower-case letters, one after another, and the number of each word's."""
        core, back, last = self.merger
        n = len(words)
        if not n:
            return np.zeros(0, np.uint32), np.zeros(0, np.int64)
        joined = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, n], pa.int32()), words), "\n")[0].as_py()
        ranks = np.array(core._core_bpe.encode_ordinary(joined + "\n"), np.int64)
        ends = np.flatnonzero(last[ranks])
        return back[ranks].astype(np.uint32), np.diff(np.concatenate([[-1], ends]))

    def distinct(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Ids of each piece."""
        out: list[np.ndarray | None] = [self.kept.get(p) for p in pieces]
        new = [i for i, ids in enumerate(out) if ids is None]
        short = [i for i in new if len(pieces[i]) <= self.long]
        for start in range(0, len(short), 20_000):
            some = short[start : start + 20_000]
            for i, e in zip(some, self.tok.encode_batch_fast([pieces[i].decode("utf-8", "replace") for i in some], add_special_tokens=False)):
                out[i] = np.array(e.ids, np.uint32)
        for i in new:
            if out[i] is None:
                out[i] = np.array(self.long_piece(pieces[i].decode("utf-8", "replace")), np.uint32)
        if len(self.kept) + len(new) > KEPT:
            self.kept.clear()
        for i in new[:KEPT]:
            if len(pieces[i]) <= 64:
                self.kept[pieces[i]] = out[i]
        return out

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, Pool]:
        """Of a batch of texts: all ids and the bounds of each text in them, then the distinct piece of each piece and
        the bounds of each text in those, and the ids of the distinct pieces."""
        data, bounds = text_bytes(column)
        n = len(data)
        if n == 0:
            empty = np.zeros(0, np.int64)
            return np.zeros(0, np.uint32), np.zeros(len(bounds), np.int64), empty, np.zeros(len(bounds), np.int64), Pool(np.zeros(0, np.uint32), empty)
        gap, letter = SPACE[data], _LETTER[data]
        cut = np.zeros(n + 1, bool)
        cut[1:] = gap
        cut[1:n] |= letter[:-1] & _MARK[data[1:]]
        cut[bounds] = True
        cut[n] = True
        starts = np.flatnonzero(cut)
        lengths = np.diff(starts)
        # Lower-case a-z and the letters of Latin-1, each of the latter two bytes long.
        folded = np.where(_UPPER[data], data + np.uint8(32), data)
        lead = data == 0xC3
        after = np.zeros(n, bool)
        after[1:] = lead[:-1]
        after &= (data >= 0x80) & (data != 0x97) & (data != 0xB7)
        folded[after & (data < 0x9F)] += np.uint8(32)
        follows = np.zeros(n, bool)
        follows[:-1] = after[1:]
        fit = letter | gap | after | (lead & follows)
        simple = np.diff(np.concatenate([[0], np.cumsum(fit)])[starts]) == lengths
        simple &= lengths <= self.long
        folded[gap] = 32
        spoilt = np.repeat(~simple, lengths)
        folded[spoilt] = data[spoilt]
        flat = pa.Array.from_buffers(pa.large_binary(), len(lengths), [None, pa.py_buffer(starts.astype(np.int64)), pa.py_buffer(folded)])
        coded = pc.dictionary_encode(flat)
        which = coded.indices.to_numpy(zero_copy_only=False)
        kinds = np.zeros(len(coded.dictionary), bool)
        kinds[which] = simple
        words = pc.utf8_rtrim(coded.dictionary.filter(pa.array(kinds)).cast(pa.large_string()), " ").cast(pa.string())
        blank = pc.equal(words, "").to_numpy(zero_copy_only=False)
        known, counts = self.plain(words.filter(pa.array(~blank)))
        others = self.distinct(coded.dictionary.filter(pa.array(~kinds)).to_pylist())
        sizes = np.zeros(len(kinds), np.int64)
        at = np.flatnonzero(kinds)
        sizes[at[~blank]] = counts
        sizes[~kinds] = np.fromiter(map(len, others), np.int64, len(others))
        first = np.zeros(len(kinds), np.int64)
        first[at[~blank]] = np.cumsum(counts) - counts
        more = sizes[~kinds]
        first[~kinds] = len(known) + np.cumsum(more) - more
        pool = np.concatenate([known, *others]).astype(np.uint32)
        per = sizes[which]
        total = np.concatenate([[0], np.cumsum(per)])
        at = np.searchsorted(starts[:-1], bounds)
        return pool[ranges(first[which], per)], total[at], which, at, Pool(pool[ranges(first, sizes)], sizes)

    def cuts(self, raw: bytes) -> np.ndarray:
        """Places within a text where a piece ends and another begins; each follows from the bytes on its two sides."""
        data = np.frombuffer(raw, np.uint8)
        return np.flatnonzero(SPACE[data[:-1]] | (_LETTER[data[:-1]] & _MARK[data[1:]])) + 1

    def leaf_of(self, raw: bytes) -> "Leaf":
        """The ids of a stretch of text, apart from its first and its last piece, which may go on beyond it."""
        at = self.cuts(raw)
        if not len(at):
            return Leaf(raw, None, raw)
        middle = raw[at[0] : at[-1]]
        return Leaf(raw[: at[0]], self.encode(pa.array([middle], pa.binary()))[0], raw[at[-1] :])

    def piece(self, raw: bytes) -> np.ndarray:
        return self.distinct([raw])[0] if raw else np.zeros(0, np.uint32)

    def concatenated(self, left: "Leaf", right: "Leaf") -> "Leaf":
        """Two neighbouring stretches as one. Around the join a window is encoded again: the last piece of the left and
        the first of the right, if no piece ends between them. It grows over following joins until pieces end on both
        of its sides; from there on nothing depends on the window, and both sides agree with the whole text."""
        ends = bool(left.tail and right.head) and len(self.cuts(left.tail[-1:] + right.head[:1])) > 0
        if left.ids is None and right.ids is None:
            return Leaf(left.tail, np.zeros(0, np.uint32), right.head) if ends else Leaf(left.tail + right.head, None, left.tail + right.head)
        if left.ids is None:
            return Leaf(left.tail, np.concatenate([self.piece(right.head), right.ids]), right.tail) if ends else Leaf(left.tail + right.head, right.ids, right.tail)
        if right.ids is None:
            return Leaf(left.head, np.concatenate([left.ids, self.piece(left.tail)]), right.head) if ends else Leaf(left.head, left.ids, left.tail + right.head)
        between = [self.piece(left.tail), self.piece(right.head)] if ends else [self.piece(left.tail + right.head)]
        return Leaf(left.head, np.concatenate([left.ids, *between, right.ids]), right.tail)

    def tree_of(self, leaves: list["Leaf"]) -> np.ndarray:
        """Ids of the text that the leaves make up, joined two by two."""
        while len(leaves) > 1:
            leaves = [self.concatenated(*leaves[i : i + 2]) if i + 1 < len(leaves) else leaves[i] for i in range(0, len(leaves), 2)]
        one = leaves[0]
        return self.piece(one.head) if one.ids is None else np.concatenate([self.piece(one.head), one.ids, self.piece(one.tail)])

    def decoded(self, ids: np.ndarray) -> str:
        return " ".join([self.names[i] for i in ids.tolist()])

    def decode_pieces(self, pool: Pool) -> pa.Array:
        """The decoded form of each piece: the library joins the names of all tokens of a text by blanks."""
        names = pa.array(self.names, pa.string()).take(pa.array(pool.ids))
        ends = np.concatenate([[0], np.cumsum(pool.sizes)]).astype(np.int32)
        return pc.binary_join(pa.ListArray.from_arrays(pa.array(ends), names), " ")


@lru_cache(maxsize=2)
def encoder(path: str | None = None) -> Encoder:
    return Encoder(path)
