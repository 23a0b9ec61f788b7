"""Patterns of strings: punctuation-induced sequences, signatures and the distance between them."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

#: Runs of ASCII letters and digits are content; every other character is punctuation by itself.
ELEMENT = "([A-Za-z0-9]+|[^A-Za-z0-9])"
UNICODE_ELEMENT = "([\\p{L}\\p{N}]+|[^\\p{L}\\p{N}])"
TAU = 0.09


def punct_sequence(value: Column, alphabet: str = "ascii") -> Column:
    """``array<struct<is_punct,ch,n_letters,n_digits>>``: the value cut at every punctuation character."""
    pattern, digits = (ELEMENT, "[^0-9]") if alphabet == "ascii" else (UNICODE_ELEMENT, "\\P{N}")
    content = "^[A-Za-z0-9]" if alphabet == "ascii" else "^[\\p{L}\\p{N}]"

    def element(e: Column) -> Column:
        punct = ~e.rlike(content)
        n = F.length(F.regexp_replace(e, digits, ""))
        return F.struct(punct.alias("is_punct"), F.when(punct, e).alias("ch"), F.when(punct, 0).otherwise(F.length(e) - n).alias("n_letters"), F.when(punct, 0).otherwise(n).alias("n_digits"))

    return F.transform(F.regexp_extract_all(value, F.lit(pattern), F.lit(1)), element)


def pattern_signature(value: Column, alphabet: str = "ascii") -> Column:
    """What the distance sees of a value: marks as they are, runs as letters and digits counted, e.g. ``L3D0| |L0D2``."""
    return F.array_join(F.transform(punct_sequence(value, alphabet), lambda e: F.when(e["is_punct"], e["ch"]).otherwise(F.concat(F.lit("L"), e["n_letters"], F.lit("D"), e["n_digits"]))), "|")


def element_distance(a: Column, b: Column) -> Column:
    """Cost of two elements put against each other; null stands for a gap."""
    longest = F.greatest(a["n_letters"] + a["n_digits"], b["n_letters"] + b["n_digits"])
    shared = F.least(a["n_letters"], b["n_letters"]) + F.least(a["n_digits"], b["n_digits"])
    return (
        F.when(a.isNull() | b.isNull(), 1.0)
        .when(a["is_punct"] & b["is_punct"], F.when(a["ch"] == b["ch"], 0.0).otherwise(1.0))
        .when(a["is_punct"] | b["is_punct"], 1.0)
        .otherwise(F.lit(1.0) - shared / longest)
    )


def no_gap_distance(a: Column, b: Column) -> Column:
    """Mean cost without gaps but at the end; a bound from above, and exact where the sequences line up."""
    costs = F.zip_with(a, b, element_distance)
    n = F.greatest(F.size(a), F.size(b))
    return F.when(n == 0, 0.0).otherwise(F.aggregate(costs, F.lit(0.0), lambda s, x: s + x) / n)


def distance_lower_bound(a: Column, b: Column) -> Column:
    """The gaps that the lengths alone force."""
    n = F.greatest(F.size(a), F.size(b))
    return F.when(n == 0, 0.0).otherwise(F.abs(F.size(a) - F.size(b)) / n)


def punct_lower_bound(a: Column, b: Column) -> Column:
    """A mark without an equal partner stands on a position of cost 1."""
    marks = lambda s: F.filter(F.transform(s, lambda e: e["ch"]), lambda c: c.isNotNull())
    count = lambda s, c: F.size(F.filter(s, lambda x: x == c))
    ma, mb = marks(a), marks(b)
    over = lambda x, y: F.aggregate(F.transform(F.array_distinct(x), lambda c: F.greatest(count(x, c) - count(y, c), F.lit(0))), F.lit(0), lambda s, v: s + v)
    p, q = F.size(a), F.size(b)
    most = F.greatest(over(ma, mb), over(mb, ma))
    return F.when((p + q) == 0, 0.0).when(most >= F.abs(p - q), F.lit(2.0) * most / (p + q + most)).otherwise(distance_lower_bound(a, b))


@lru_cache(maxsize=65536)
def parse_signature(sig: str) -> tuple[tuple[str, int, int], ...]:
    """Elements of a signature as ``(mark or '', letters, digits)``."""
    if not sig:
        return ()
    parts, out, i = re.findall(r"L(\d+)D(\d+)(?:\||$)|(.)(?:\||$)", sig, re.S), [], 0
    for letters, digits, mark in parts:
        out.append((mark, 0, 0) if mark else ("", int(letters), int(digits)))
        i += 1
    return tuple(out)


def sequence_of(value: str) -> tuple[tuple[str, int, int], ...]:
    return tuple((e, 0, 0) if not re.match("[A-Za-z0-9]", e) else ("", sum(c.isalpha() for c in e), sum(c.isdigit() for c in e)) for e in re.findall(ELEMENT, value))


def cost(a: tuple[str, int, int], b: tuple[str, int, int]) -> float:
    if a[0] or b[0]:
        return 0.0 if a[0] == b[0] else 1.0
    return 1.0 - (min(a[1], b[1]) + min(a[2], b[2])) / max(a[1] + a[2], b[1] + b[2])


def align(u, v, mode: str = "min_avg") -> float:
    """Distance of two sequences.

    ``min_avg`` is the smallest mean cost over alignments: with k pairs an alignment has length p + q - k, so the
    smallest cost for each k decides. ``min_sum`` divides the smallest sum by its longest alignment. ``no_gap`` pads.
    """
    p, q = len(u), len(v)
    if not p or not q:
        return 0.0 if p == q else 1.0
    if mode == "no_gap":
        return (sum(cost(a, b) for a, b in zip(u, v)) + abs(p - q)) / max(p, q)
    if mode == "min_sum":
        row = [(float(j), -j) for j in range(q + 1)]
        for i, a in enumerate(u, 1):
            new = [(float(i), -i)]
            for j, b in enumerate(v, 1):
                new.append(min((row[j - 1][0] + cost(a, b), row[j - 1][1] - 1), (row[j][0] + 1, row[j][1] - 1), (new[j - 1][0] + 1, new[j - 1][1] - 1)))
            row = new
        return row[q][0] / -row[q][1]
    far = float("inf")
    most = min(p, q)
    # best[j][k]: smallest cost of k pairs among the elements so far
    best = [[0.0] + [far] * most for _ in range(q + 1)]
    for a in u:
        new = [[0.0] + [far] * most]
        for j, b in enumerate(v, 1):
            c, up, left, corner = cost(a, b), best[j], new[j - 1], best[j - 1]
            new.append([min(up[k], left[k], corner[k - 1] + c if k else far) for k in range(most + 1)])
        best = new
    return min((s + p + q - 2 * k) / (p + q - k) for k, s in enumerate(best[q]) if s < far)


def pattern_distance(a: Column, b: Column, mode: str = "min_avg") -> Column:
    """Distance of two signatures; each distinct pair of a batch is aligned once."""

    @pandas_udf("double")
    def run(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for x, y in batches:
            known: dict[tuple[str, str], float] = {}
            out = []
            for s, t in zip(x, y):
                if s is None or t is None:
                    out.append(None)
                    continue
                if (s, t) not in known:
                    known[s, t] = align(parse_signature(s), parse_signature(t), mode)
                out.append(known[s, t])
            yield pd.Series(out, dtype="float64")

    return run(a, b)
