"""The methods that the engine is compared with, as solvers of the same tasks."""

from __future__ import annotations

import heapq
import itertools
import re
import time
from collections.abc import Callable
from hashlib import blake2b
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame

from exemplar.storage import importable, n_shuffle

TOKENS = ("[0-9]+", "[A-Za-z]+", "[A-Z]+", "[a-z]+", "[A-Za-z0-9]+", " +", "-", "/", "\\.", ",", "@", ":", "#", "_", "\\(", "\\)")
VERDICT = "task_id string, system string, solved boolean"


def menu(train: list[tuple[str, str]], test: list[tuple[str, str]]) -> bool:
    """One entry of a menu of whole-value transformations."""
    entries: list[Callable[[str], str]] = [str.strip, lambda s: re.sub(" +", " ", s), unescape, str.title, str.upper, str.lower, lambda s: "", lambda s: str(float(s)), lambda s: str(int(float(s)))]

    def same(f: Callable[[str], str], pairs: list[tuple[str, str]]) -> bool:
        try:
            return all(f(x) == y for x, y in pairs)
        except ValueError:
            return False

    return any(same(f, train) and same(f, test) for f in entries)


def input_only(train: list[tuple[str, str]], test: list[tuple[str, str]]) -> bool:
    """Extractions that the inputs alone suggest; right if any of them gives all outputs."""
    out: list[Callable[[str], str | None]] = [lambda s: re.sub("[^0-9]", "", s), lambda s: re.sub("[^A-Za-z]", "", s)]
    for k in range(-3, 6):
        out.append(lambda s, k=k: (p := re.findall("[A-Za-z0-9]+", s)) and -len(p) <= k < len(p) and p[k] or None)
        for d in " ,-/.@:_#":
            out.append(lambda s, k=k, d=d: (p := s.split(d)) and -len(p) <= k < len(p) and p[k].strip() or None)
    return any(all(f(x) == y for x, y in train + test) for f in out)


def _positions(s: str) -> dict[tuple, int]:
    """Places in a string, as the k-th boundary of a token from either end, or a fixed place."""
    out: dict[tuple, int] = {}
    for i in range(min(4, len(s)) + 1):
        out["abs", i], out["end", i] = i, len(s) - i
    for t in TOKENS:
        found = list(re.finditer(t, s))
        for k, m in enumerate(found[:4]):
            out["start", t, k], out["stop", t, k] = m.start(), m.end()
        for k, m in enumerate(reversed(found[-3:])):
            out["start", t, -1 - k], out["stop", t, -1 - k] = m.start(), m.end()
    return out


def string_pbe(train: list[tuple[str, str]], test: list[tuple[str, str]]) -> bool:
    """Concatenations of substrings between token boundaries and constants, from string primitives only."""
    where = [_positions(x) for x, _ in train]
    shared = set(where[0]).intersection(*where[1:])
    pieces: dict[tuple[str, ...], tuple] = {}
    for a in shared:
        for b in shared:
            cut = tuple(x[w[a] : w[b]] for (x, _), w in zip(train, where))
            if "" not in cut:
                pieces.setdefault(cut, (a, b))
    ordered = sorted(pieces.items(), key=lambda p: -sum(map(len, p[0])))

    def parts(rest: tuple[str, ...], depth: int) -> list | None:
        if not any(rest):
            return []
        if rest in pieces:
            return [pieces[rest]]
        if depth:
            for cut, place in ordered[:400]:
                if all(r.startswith(c) for r, c in zip(rest, cut)):
                    more = parts(tuple(r[len(c) :] for r, c in zip(rest, cut)), depth - 1)
                    if more is not None:
                        return [place, *more]
            for n in (1, 2, 3):
                if len({r[:n] for r in rest}) == 1 and min(map(len, rest)) >= n:
                    more = parts(tuple(r[n:] for r in rest), depth - 1)
                    if more is not None:
                        return [rest[0][:n], *more]
        return [rest[0]] if len(set(rest)) == 1 else None

    program = parts(tuple(y for _, y in train), 5)
    if program is None:
        return False
    for x, y in test:
        w = _positions(x)
        if "".join(p if isinstance(p, str) else x[w[p[0]] : w[p[1]]] if p[0] in w and p[1] in w else "\x00" for p in program) != y:
            return False
    return True


Table = tuple[tuple[str, ...], ...]


def _down(cells: list[str]) -> list[str]:
    """Each empty cell takes the value above it."""
    return list(itertools.accumulate(cells, lambda above, own: own or above))


def _reshapes(table: Table):
    """``(operator, table)``: tables that one operator makes of a table of text cells."""
    width, rows = len(table[0]), range(len(table))
    for c in range(width):
        cells = [r[c] for r in table]
        if width > 1:
            yield ("drop", c), tuple(r[:c] + r[c + 1 :] for r in table)
        if c + 1 < width:
            yield ("merge", c), tuple(r[:c] + (r[c] + r[c + 1],) + r[c + 2 :] for r in table)
            yield ("move", c), tuple(r[:c] + (r[c + 1], r[c]) + r[c + 2 :] for r in table)
        if width < 4:
            yield ("copy", c), tuple((*r, r[c]) for r in table)
            for d in " ,-/.@:_#":
                if all(d in x for x in cells):
                    yield ("split", c, d), tuple(r[:c] + tuple(r[c].split(d, 1)) + r[c + 1 :] for r in table)
            for t in ("[0-9]+", "[A-Za-z]+"):
                if all(re.search(t, x) for x in cells):
                    yield ("extract", c, t), tuple((*r, re.search(t, r[c])[0]) for r in table)
                # A column in two: cells that are all of a class, and the others.
                if any(re.fullmatch(t, x) for x in cells) and not all(re.fullmatch(t, x) for x in cells):
                    yield ("divide", c, t), tuple(r[:c] + ((r[c], "") if re.fullmatch(t, r[c]) else ("", r[c])) + r[c + 1 :] for r in table)
        if "" in cells:
            full = _down(cells)
            yield ("fill", c), tuple(r[:c] + (full[i],) + r[c + 1 :] for i, r in zip(rows, table))
            if any(cells):
                yield ("delete", c), tuple(r for r in table if r[c])
        if width > 2 and c:
            # Columns after the key become rows of a name and a value, and back.
            yield ("fold", c), tuple((*r[:c], x) for r in table for x in r[c:])
    if width > 1 and len(table) % 2 == 0 and all(a[:-1] == b[:-1] for a, b in zip(table[::2], table[1::2])):
        yield ("unfold",), tuple((*a, b[-1]) for a, b in zip(table[::2], table[1::2]))
    if width <= 8 and len(table) <= 8:
        yield ("transpose",), tuple(zip(*table))


def _distance(table: Table, goal: tuple[str, ...]) -> float:
    """How far a table is from the wanted column: rows and cells too many, and wanted cells that no cell holds."""
    rows = abs(len(table) - len(goal))
    return rows + 0.5 * (len(table[0]) - 1) + sum(0 if y in r else 1 if any(y in c for c in r) else 2 for r, y in zip(table, goal)) / len(goal)


def _within_reach(table: Table, goal: tuple[str, ...], steps: int) -> bool:
    """Whether the wanted column may be made in so many steps: an operator cuts cells and joins two at most, so a wanted
    cell has at most two to the power of the steps pieces that stand in cells of the table."""
    if steps == 0:
        return table == tuple((y,) for y in goal)
    text = "\x00".join({c for r in table for c in r})
    for y in goal:
        at = pieces = 0
        while at < len(y):
            lo, hi = at, len(y)
            while lo < hi:  # the longest piece from here
                mid = (lo + hi + 1) // 2
                lo, hi = (mid, hi) if y[at:mid] in text else (lo, mid - 1)
            at, pieces = lo, pieces + 1 if lo > at else 1 << 30
            if pieces > 1 << steps:
                return False
    return True


def _stepped(table: Table, step: tuple) -> Table | None:
    return next((t for op, t in _reshapes(table) if op == step), None)


def reshape(train: list[tuple[str, str]], test: list[tuple[str, str]], timeout_s: float = 60.0, depth: int = 5) -> bool:
    """Best-first search over table operators by table edit distance, within a time limit.

    Operators work on whole tables, so a program that changes rows gives no cell for each input and is none. Tables that
    cannot lead to the wanted column are left out; those that wait are kept as the table before and a step.
    """
    goal, every = tuple(y for _, y in train), tuple((x,) for x, _ in train + test)
    start = every[: len(train)]
    mark = lambda t: blake2b("\x00".join("\x01".join(r) for r in t).encode("utf-8", "surrogatepass"), digest_size=16).digest()
    order, seen, until = [(_distance(start, goal), 0, start, ())], {mark(start)}, time.monotonic() + timeout_s
    if not _within_reach(start, goal, depth):
        return False
    while order and time.monotonic() < until:
        _, _, table, path = heapq.heappop(order)
        if path:
            table = _stepped(table, path[-1])
        if table == tuple((y,) for y in goal):
            full = every
            for step in path:
                full = _stepped(full, step)
                if full is None:
                    return False
            return [r[0] for r in full] == [y for _, y in train + test]
        if len(path) < depth:
            for op, t in _reshapes(table):
                if t and (m := mark(t)) not in seen:
                    seen.add(m)
                    if _within_reach(t, goal, depth - len(path) - 1):
                        heapq.heappush(order, (len(path) + 1 + _distance(t, goal), len(seen), table, (*path, op)))
    return False


SOLVERS = {"menu": menu, "input_only": input_only, "string_pbe": string_pbe, "reshape": reshape}


def run(examples: DataFrame, system: str, **options) -> DataFrame:
    """``(task_id, system, solved)``: one group per task, each of a handful of rows. Null inputs and outputs count as
    unsolved."""
    importable(examples.sparkSession)

    def solver(train: list[tuple[str, str]], test: list[tuple[str, str]]) -> bool:
        return all(isinstance(v, str) for pair in train + test for v in pair) and SOLVERS[system](train, test, **options)

    def one(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("row_idx")
        split = {s: list(zip(own.input, own.output)) for s, own in rows.groupby("split")}
        return pd.DataFrame([(key[0], system, bool(split.get("train") and split.get("test") and solver(split["train"], split["test"])))], columns=["task_id", "system", "solved"])

    # Dealt by number: a few rows may be a minute's search, and Spark would put them all into one partition.
    return examples.repartition(n_shuffle(examples.sparkSession), "task_id").groupBy("task_id").applyInPandas(one, VERDICT)
