"""Quality rules that are learned as a decision list and run as one conditional expression.

Statistics of each text come from built-in functions only. A bounded sample of labelled documents is the ground on
which rules are grown and pruned by sequential covering: a rule gets one threshold condition after another as long as
it gains information on the growing part, loses its last conditions as long as that helps on the pruning part, and the
documents that it covers leave the sample. What comes out is an ordered list of conjunctions, and ``verdict`` turns it
into one nested ``CASE WHEN``.
"""

from __future__ import annotations

import bisect
import math
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, let, set_aside, table

#: Words are runs of anything but blank and tab to carriage return.
GAP = "[\\x20\\x09-\\x0D]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 8
#: At most so many labelled documents are learned from: those with the smallest keyed hash.
MAX_LABELLED = 2000
FEATURES = ("symbol_share", "repeat_share", "dup_line_share", "mean_word", "upper_share", "mark_share", "digit_share", "n_words")


class Condition(NamedTuple):
    feature: str
    above: bool
    value: float

    def holds(self, row: dict) -> bool:
        return row[self.feature] > self.value if self.above else row[self.feature] <= self.value

    def column(self) -> Column:
        return F.col(self.feature) > self.value if self.above else F.col(self.feature) <= self.value

    def sql(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.value!r}"


class Rule(NamedTuple):
    """A conjunction; texts that it covers are rejected."""

    conditions: tuple[Condition, ...]

    def covers(self, row: dict) -> bool:
        return all(c.holds(row) for c in self.conditions)


def _text(text: str) -> Column:
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def _pairs(a: Column, shift: int) -> Column:
    """Each element hashed with the one ``shift`` places on; the last ``shift`` elements have none."""
    return let(a, lambda x: F.zip_with(x, F.slice(x, F.lit(1 + shift), F.lit(1 << 28)), lambda u, v: F.xxhash64(u, v)))


def statistics(docs: DataFrame, text: str = "text", window: int = WINDOW) -> DataFrame:
    """``docs`` with the columns ``n_words word_chars n_symbols n_dup_lines n_repeat_words`` and shares made of them.

    All work is within the row: the windows of a text are hashed by doubling (2, 4, 8 words), and only a text in which
    some hash occurs twice sorts its windows to find the words that they cover.
    """
    steps = [2**k for k in range(int(math.log2(window)))]
    assert 2 ** len(steps) == window, "a window is a power of two"
    df = docs.withColumn("_t", _text(text))
    df = df.withColumn("_words", F.filter(F.split("_t", GAP), lambda w: w != ""))
    df = df.withColumn("_lines", F.filter(F.split("_t", "\n", -1), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")))
    hashed = F.transform("_words", lambda w: F.xxhash64(w))
    for s in steps:
        hashed = _pairs(hashed, s)
    df = df.withColumn("_h", F.when(F.size("_words") >= window, F.slice(hashed, F.lit(1), F.size("_words") - (window - 1))).otherwise(F.array().cast("array<bigint>")))
    df = df.withColumn(
        "_at",
        F.when(
            F.size(F.array_distinct("_h")) < F.size("_h"),
            F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
        ),
    )
    n = F.size("_at")
    before = F.slice("_at", 1, n - 1)
    after = F.slice("_at", 2, n - 1)
    twin = F.zip_with(before, after, lambda x, y: F.when(x["h"] == y["h"], F.array(x["i"], y["i"])))
    df = df.withColumn("_at", F.when(n > 1, F.sort_array(F.array_distinct(F.flatten(F.filter(twin, lambda p: p.isNotNull()))))))
    m = F.size("_at")
    gaps = F.zip_with(F.slice("_at", 1, m - 1), F.slice("_at", 2, m - 1), lambda x, y: F.least(y - x, F.lit(window)))
    repeated = F.when(m > 0, F.aggregate(F.when(m > 1, gaps).otherwise(F.array().cast("array<int>")), F.lit(window), lambda s, x: s + x)).otherwise(0)
    lines = F.size("_lines")
    n_words = F.size("_words").cast("long")
    made = {*FEATURES, "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines"}
    df = df.select(
        *[c for c in docs.columns if c.lower() not in made],
        n_words.alias("n_words"),
        F.length(F.array_join("_words", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("_t", f"[^{SYMBOLS}]+", "")).cast("long").alias("n_symbols"),
        (lines - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(repeated, F.lit(0)).cast("long").alias("n_repeat_words"),
        lines.cast("long").alias("n_lines"),
        F.length(F.regexp_replace("_t", "[^A-Z]+", "")).alias("_upper"),
        F.length(F.regexp_replace("_t", "[^!?.,;:]+", "")).alias("_marks"),
        F.length(F.regexp_replace("_t", "[^0-9]+", "")).alias("_digits"),
    )
    per_char = F.greatest(F.col("word_chars"), F.lit(1))
    per_word = F.greatest(F.col("n_words"), F.lit(1))
    shares = {
        "symbol_share": F.col("n_symbols") / per_char,
        "repeat_share": F.col("n_repeat_words") / per_word,
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "mean_word": F.col("word_chars") / per_word,
        "upper_share": F.col("_upper") / per_char,
        "mark_share": F.col("_marks") / per_char,
        "digit_share": F.col("_digits") / per_char,
    }
    return df.withColumns(shares).drop("_upper", "_marks", "_digits")


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (F.lit(100) * F.col("n_repeat_words") > F.lit(30) * F.col("n_words"))


def _gain(covered: tuple[int, int], before: tuple[int, int]) -> float:
    """Information that a further condition brings on the rejected documents it still covers."""
    p, n = covered
    if not p:
        return 0.0
    return p * (math.log2(p / (p + n)) - math.log2(before[0] / sum(before)))


def _count(rows: list[dict]) -> tuple[int, int]:
    bad = sum(r["bad"] for r in rows)
    return bad, len(rows) - bad


def _cuts(values: list[float], most: int = 24) -> list[float]:
    """Middles between neighbouring distinct values, at most ``most`` of them, evenly spread."""
    distinct = sorted(set(values))
    mids = [(a + b) / 2 for a, b in zip(distinct, distinct[1:])]
    return mids if len(mids) <= most else [mids[i * (len(mids) - 1) // (most - 1)] for i in range(most)]


def grow(rows: list[dict], features: tuple[str, ...], longest: int = 4) -> Rule:
    """Add the condition of the highest gain until only rejected documents are covered."""
    conditions: list[Condition] = []
    while len(conditions) < longest:
        now = _count(rows)
        if not now[0] or not now[1]:
            break
        best, top = None, 1e-9
        for f in features:
            ordered = sorted((r[f], r["bad"]) for r in rows)
            values, bad = [v for v, _ in ordered], [0]
            for _, x in ordered:
                bad.append(bad[-1] + x)
            for value in _cuts(values):
                k = bisect.bisect_right(values, value)
                below = bad[k], k - bad[k]
                for above, covered in ((True, (now[0] - below[0], now[1] - below[1])), (False, below)):
                    gain = _gain(covered, now)
                    if gain > top:
                        best, top = Condition(f, above, value), gain
        if best is None:
            break
        conditions.append(best)
        rows = [r for r in rows if best.holds(r)]
    return Rule(tuple(conditions))


def prune(rule: Rule, rows: list[dict]) -> Rule:
    """Cut conditions from the end while the rest does no worse on documents that it was not grown on."""

    def worth(r: Rule) -> float:
        p, n = _count([x for x in rows if r.covers(x)])
        return (p - n) / (p + n) if p + n else -1.0

    best = rule
    for k in range(len(rule.conditions) - 1, 0, -1):
        shorter = Rule(rule.conditions[:k])
        if worth(shorter) >= worth(best):
            best = shorter
    return best


def learn(rows: list[dict], features: tuple[str, ...] = FEATURES, precision: float = 0.9, most: int = 12) -> list[Rule]:
    """Sequential covering: rules against the documents marked ``bad``, the first to be tried first.

    A third of the rows, every third one, is kept for pruning. Learning ends when a new rule covers no further bad
    document or more good ones than ``precision`` allows. Without bad or without good rows there is no rule.
    """
    growing, pruning = [r for i, r in enumerate(rows) if i % 3], rows[::3]
    rules: list[Rule] = []
    while len(rules) < most and _count(growing)[0] and _count(growing)[1]:
        rule = prune(grow(growing, features), pruning)
        if not rule.conditions:
            break
        covered = _count([r for r in growing + pruning if rule.covers(r)])
        if covered[0] < 3 or covered[0] < precision * sum(covered):
            break
        rules.append(rule)
        growing = [r for r in growing if not rule.covers(r)]
        pruning = [r for r in pruning if not rule.covers(r)]
    return rules


def verdict(rules: list[Rule]) -> Column:
    """The decision list as one ordered conditional expression: false for a text that some rule covers, else true."""
    out: Column | None = None
    for rule in rules:
        test = rule.conditions[0].column()
        for c in rule.conditions[1:]:
            test = test & c.column()
        out = F.when(test, F.lit(False)) if out is None else out.when(test, F.lit(False))
    return F.lit(True) if out is None else out.otherwise(F.lit(True))


def labelled_rows(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> list[dict]:
    """Statistics of at most ``limit`` labelled documents that the base rules let pass, in a fixed order.

    The labels of the smallest keyed hashes are taken before any text is read. A document with several labels counts as
    bad if one of them says so; labels without a quality and documents without a label are left out.
    """
    chosen = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.min("quality").alias("_quality"))
    chosen = chosen.orderBy(F.xxhash64(F.lit("labels"), "_id"), "_id").limit(limit)
    texts = docs.select(F.col("doc_id").cast("long").alias("_doc"), F.col("text")).join(F.broadcast(chosen), F.col("_doc") == F.col("_id"))
    stats = statistics(texts).withColumn("_failed", base_failed())
    rows = [r.asDict() for r in stats.select("_doc", "_quality", "_failed", *FEATURES).collect() if not r["_failed"]]
    rows.sort(key=lambda r: (hash((r["_doc"] * 2654435761) % 2**32), r["_doc"]))
    return [{f: float(r[f]) for f in FEATURES} | {"bad": int(r["_quality"] == 0)} for r in rows]


def judge(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELLED) -> DataFrame:
    """``docs`` with their statistics, ``base_failed`` and ``kept``.

    Null and empty texts have no words and fail the base rule. Each row is judged by itself, so repeated rows get equal
    verdicts. Without usable labels every text that passes the base rule is kept. Columns of ``docs`` whose names clash
    with a statistic are replaced by it.
    """
    rules = learn(labelled_rows(docs, labels, limit))
    scored = statistics(docs)
    return scored.withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & verdict(rules))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    out = judge(docs, table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents that the rules reject go."""
    rules = learn(labelled_rows(docs, table(spark, sf_dir, "labels")))
    # The columns go along under names that no statistic has, and each text once.
    slim, back = set_aside(docs, ("text",))
    # The row number keeps the optimiser from repeating the statistics inside the filter.
    scored = statistics(slim).withColumn("_kept", ~base_failed() & verdict(rules)).withColumn("_at", F.monotonically_increasing_id())
    return scored.where(F.col("_kept") & (F.col("_at") >= 0)).select(*back)
