"""Secret scans with built-in functions: fixed patterns, and entropy of sliding windows over candidate strings.

A pattern's places follow from what lies between its matches: splitting a text at the pattern and extracting the
pattern walk over the same matches, so starts are running sums of lengths, in code points.

The method adds strings of the candidate alphabet that no pattern caught. A window moves over each; the counts of its
characters, packed twelve to a number, and the sum of c log c change by one character in and one out, and the highest
entropy of a window is held against the threshold of the string's character class. Every candidate has a class by the
characters that it is made of; thresholds follow the size of the class's alphabet. Strings on the allow list, which is
matched against whole strings, are left out.

Thresholds trade random strings that are missed for words that are caught. Of random strings of 24 characters about
0.2 % are missed with letters and digits, 1.5 % of letters of both cases, and 26 % of letters of one case, since words of
prose reach the same entropy up to there (3.58 bits in the given documents); tests hold these rates.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, let

KINDS = ("assign", "access", "hex", "entropy")
KEYWORD = "(?i)(?:password|passwd|secret|token|api_?key)"
ASSIGN = "(?i)(password|passwd|secret|token|api_?key)[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = "AKIA[A-Z0-9]{16,}+"
HEX = "[0-9a-f]{24,}+"
#: Runs of the candidate alphabet, whole: possessive, and begun only where a run begins.
CANDIDATE = "(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}+"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
WINDOW = 20
#: Classes in the order in which they are tried: what a candidate is made of, and the bits of a window from which it
#: counts as a secret; None: never. Marks are + / _ = and -.
CLASSES = (
    ("digits and marks", "^[0-9+/_=-]+$", None),
    ("hexadecimal", "^(?:[0-9a-f-]+|[0-9A-F-]+)$", 2.9),
    ("one case and digits", "^(?=.*[0-9])(?:[a-z0-9+/_=-]+|[A-Z0-9+/_=-]+)$", 3.4),
    ("both cases and digits", "^(?=.*[0-9]).+$", 3.6),
    ("letters of one case", "^(?:[a-z]+|[A-Z]+|[A-Z][a-z]+)$", 3.65),
    ("letters of both cases", "^[A-Za-z]+$", 3.7),
    ("letters and marks", "^.+$", 4.1),
)
#: Whole strings that look random and are no secrets: keys of documentation, alphabets and counts, identifiers with
#: dashes, paths of words.
ALLOWED = (
    "(?i)^[a-z0-9+]*(?:example|sample|placeholder|dummy)(?:key|token|secret)?=*$|^[a-z]{0,4}(?:0?123456789|abcdefghijklmnop)[a-z0-9]*$"
    "|^[0-9a-f]{8}(?:-[0-9a-f]{4}){3}-[0-9a-f]{12}$|^/?(?:[a-z]+[/_-])+[a-z]*[0-9]{0,4}/?$"
)


def _lengths(parts: Column) -> Column:
    return F.transform(parts, lambda s: F.length(s))


def spans_of(text: Column, pattern: str, keep: str | None = None) -> Column:
    """``array<struct<start,end,value>>`` of a pattern's leftmost matches; with ``keep``, a group's text is the value."""
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = matches if keep is None else F.regexp_extract_all(text, F.lit(pattern), F.lit(int(keep)))
    between = F.slice(_lengths(F.split(text, pattern, -1)), F.lit(1), F.size(matches))
    steps = F.arrays_zip(between.alias("gap"), _lengths(matches).alias("size"), values.alias("value"))
    span = "array<struct<start:int,end:int,value:string>>"

    def placed(some: Column, begin: Column) -> Column:
        def step(state: Column, x: Column) -> Column:
            start = state["at"] + x["gap"]
            one = F.struct(start.alias("start"), (start + x["size"]).alias("end"), x["value"].alias("value"))
            return F.struct((start + x["size"]).alias("at"), F.concat(state["out"], F.array(one)).alias("out"))

        return F.aggregate(some, F.struct(begin.alias("at"), F.array().cast(span).alias("out")), step, lambda s: s["out"])

    def in_blocks(every: Column) -> Column:
        """Appending copies, so many matches go in blocks, as many as there are in one."""
        block = F.greatest(F.lit(32), F.ceil(F.sqrt(F.size(every).cast("double"))).cast("int"))
        blocks = F.transform(F.sequence(F.lit(0), F.ceil(F.size(every) / block).cast("int") - 1), lambda k: F.slice(every, k * block + 1, block))

        def joined(cut: Column) -> Column:
            totals = F.transform(cut, lambda b: F.aggregate(b, F.lit(0), lambda t, x: t + x["gap"] + x["size"]))
            begins = F.aggregate(totals, F.array(F.lit(0)), lambda t, x: F.concat(t, F.array(F.element_at(t, -1) + x)))
            return F.flatten(F.zip_with(cut, F.slice(begins, F.lit(1), F.size(cut)), placed))

        return let(blocks, joined)

    return let(steps, lambda every: F.when(F.size(every) > 0, in_blocks(every)).otherwise(F.array().cast(span)))


def window_entropy(value: Column, window: int = WINDOW) -> Column:
    """The highest Shannon entropy in bits of ``window`` characters in a row, by counts that move with the window.

    Five bits of a number hold a count, so the counts of the whole alphabet are six numbers, two of which change in a
    step. ``window`` is at most 30.
    """
    per = 12
    weigh = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(window + 2)])
    one = F.array(*[F.lit(1 << 5 * r).cast("long") for r in range(per)])
    state = F.struct(F.array_repeat(F.lit(0).cast("long"), len(ALPHABET) // per + 1).alias("n"), F.lit(0.0).alias("sum"), F.lit(0.0).alias("top"))

    def held(counts: Column, c: Column) -> Column:
        packed = F.get(counts, F.floor(c / per).cast("int"))
        return F.call_function("shiftright", packed, (c % per * 5).cast("int")).bitwiseAND(F.lit(31).cast("long")).cast("int")

    def move(s: Column, x: Column) -> Column:
        old = held(s["n"], x["old"])
        less = F.when(x["old"].isNull(), s["sum"]).otherwise(s["sum"] - F.get(weigh, old) + F.get(weigh, old - 1))
        now = held(s["n"], x["new"]) - F.when(x["old"] == x["new"], 1).otherwise(0)
        total = less - F.get(weigh, now) + F.get(weigh, now + 1)
        unit = lambda c: F.get(one, (c % per).cast("int"))
        at = lambda c, j: F.floor(c / per) == j
        counts = F.transform(s["n"], lambda n, j: n + F.when(at(x["new"], j), unit(x["new"])).otherwise(0) - F.when(at(x["old"], j), unit(x["old"])).otherwise(0))
        bits = F.lit(math.log2(window)) - total / window
        top = F.when(x["i"] >= window - 1, F.greatest(s["top"], bits)).otherwise(s["top"])
        return F.struct(counts.alias("n"), total.alias("sum"), top.alias("top"))

    def top_of(letters: Column) -> Column:
        steps = F.transform(letters, lambda c, i: F.struct(c.alias("new"), F.when(i >= window, F.get(letters, i - window)).alias("old"), i.alias("i")))
        return F.aggregate(steps, state, move, lambda s: s["top"])

    return let(F.transform(F.split(value, ""), lambda c: F.instr(F.lit(ALPHABET), c)), top_of)


def _named(spans: Column, kind: str) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(KINDS.index(kind)).alias("rank"), s["end"].alias("end"), s["value"].alias("value")))


def _nothing() -> Column:
    return F.array().cast("array<struct<start:int,rank:int,end:int,value:string>>")


def scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``secrets array<struct<start,rank,end,value>>``, sorted by place, then kind.

    ``rank`` numbers ``KINDS``. Null and empty texts have none. Each row is scanned by itself, so repeated rows get
    equal results. A text without a keyword, digit run or candidate costs one look for each pattern.
    """
    t = F.coalesce(F.col(text).cast("string"), F.lit(""))
    df = docs.withColumn("_t", t)
    t = F.col("_t")
    df = df.withColumn("_assign", F.when(t.rlike(KEYWORD), _named(F.filter(spans_of(t, ASSIGN, "2"), lambda s: F.length(s["value"]) >= 6), "assign")))
    df = df.withColumn("_access", F.when(t.contains("AKIA"), _named(spans_of(t, ACCESS), "access")))
    df = df.withColumn("_hex", F.when(t.rlike(HEX), _named(spans_of(t, HEX), "hex")))
    df = df.withColumn("_base", F.sort_array(F.concat(*[F.coalesce(F.col(c), _nothing()) for c in ("_assign", "_access", "_hex")])))

    def loud(s: Column) -> Column:
        bar = F.lit(None).cast("double")
        for _, looks, bits in reversed(CLASSES):
            bar = F.when(s["value"].rlike(looks), F.lit(bits).cast("double")).otherwise(bar)
        test = F.when(bar.isNotNull(), window_entropy(s["value"]) >= bar).otherwise(False)
        free = ~F.exists(F.col("_base"), lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))
        return free & ~s["value"].rlike(ALLOWED) & test

    digits = t.rlike(CANDIDATE)
    df = df.withColumn("_more", F.when(digits, F.filter(_named(spans_of(t, CANDIDATE), "entropy"), loud)))
    return df.withColumn("secrets", F.sort_array(F.concat("_base", F.coalesce("_more", _nothing())))).drop("_t", "_assign", "_access", "_hex", "_base", "_more")


def _written(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["rank"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def _of_rank(rank: int) -> Column:
    return F.size(F.filter("secrets", lambda s: s["rank"] == rank)).cast("long")


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scan(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "secrets")
    count = {k: _of_rank(i).alias(f"n_{k}") for i, k in enumerate(KINDS)}
    base = F.filter("secrets", lambda s: s["rank"] < 3)
    return out.select("doc_id", count["assign"], count["access"], count["hex"], F.sha2(_written(base), 256).alias("base_sha256"), _written(F.col("secrets")).alias("spans"))
