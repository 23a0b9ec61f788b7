"""First-level ranking of functions for a task, and second-level ranking of programs."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from exemplar.functions.catalog import EXAMPLES, FUNCTIONS, OPEN, opened
from exemplar.functions.pattern import distance_lower_bound, pattern_distance, pattern_signature, punct_lower_bound, punct_sequence
from exemplar.functions.units import conversion_table
from exemplar.storage import importable, materialize, materialize_all

CLASSES = {"lower": "[a-z]", "upper": "[A-Z]", "digit": "[0-9]", "blank": " ", "punct": "[^A-Za-z0-9 ]"}


def example_index(spark: SparkSession) -> DataFrame:
    """The arguments that native functions are known to take."""
    return spark.createDataFrame([(f, v, "builtin") for f, values in EXAMPLES.items() for v in values], "fn_id string, value string, provenance string")


def rank_by_pattern(examples: DataFrame, index: DataFrame, k: int) -> DataFrame:
    """Score: the smallest pattern distance between an argument in the index and an input; lower is better.

    Inputs and arguments are collapsed to distinct signatures before they meet; lengths and marks bound a pair's distance
    from below, and only pairs whose bound is within the best bound from above of their task are aligned. Null inputs
    are left out; a task without inputs has no candidates.
    """
    importable(examples.sparkSession)
    sign = lambda c: (pattern_signature(F.col(c)).alias("sig"), punct_sequence(F.col(c)).alias("seq"))
    inputs = examples.where("input is not null").select("task_id", "input").distinct().select("task_id", *sign("input")).groupBy("task_id", "sig").agg(F.first("seq").alias("seq"))
    args = index.select("fn_id", "value").distinct().select("fn_id", *sign("value")).groupBy("fn_id", "sig").agg(F.first("seq").alias("seq"))
    shapes = args.groupBy(F.col("sig").alias("fs")).agg(F.first("seq").alias("fseq"))
    asked = inputs.groupBy(F.col("sig").alias("ts")).agg(F.first("seq").alias("tseq"))
    every = asked.crossJoin(shapes)  # distinct shapes of tasks' inputs against those of the index, both far fewer than values
    alike = F.size("tseq").between(F.size("fseq") * 0.1, F.size("fseq") * 10 + 1)
    # Of a text far longer or shorter than an argument the mixture of its elements is compared, over the whole text.
    unlike = every.where(~alike).select("ts", "fs", (0.5 + mixture_distance(F.col("tseq"), F.col("fseq")) / 2).alias("d"))
    least = F.greatest(distance_lower_bound(F.col("tseq"), F.col("fseq")), punct_lower_bound(F.col("tseq"), F.col("fseq")))
    # The k nearest functions are among the shapes whose bound is small; the others are aligned if the bound lets them in.
    near = F.row_number().over(Window.partitionBy("ts").orderBy("least", "fs")) <= 8 * k
    met = every.where(alike).select("ts", "fs", least.alias("least")).withColumn("near", near)
    met = materialize(met.select("ts", "fs", "least", F.when(F.col("near"), pattern_distance(F.when(F.col("near"), F.col("ts")), F.col("fs"))).alias("d")), "distances")
    far = met.where("d is not null").select("ts", "fs", "d").unionByName(unlike)
    worst = met.where("d is not null").groupBy("ts").agg(F.sort_array(F.collect_list("d")).alias("ds")).select("ts", F.element_at("ds", F.least(F.size("ds"), F.lit(k))).alias("kth"))
    open_ = met.where("d is null").join(worst, "ts").where("least <= kth")
    if not open_.isEmpty():
        far = far.unionByName(open_.select("ts", "fs", pattern_distance(F.col("ts"), F.col("fs")).alias("d")))
    score = inputs.select("task_id", F.col("sig").alias("ts")).join(far, "ts").join(args.select("fn_id", F.col("sig").alias("fs")), "fs").groupBy("task_id", "fn_id").agg(F.min("d").alias("score"))
    return _top(score, F.col("score").asc(), k, "pattern")


def mixture_distance(a: Column, b: Column) -> Column:
    """How little two sequences have in common in the shares of their elements: marks, words, numbers and mixed runs."""
    kinds = lambda s: F.transform(s, lambda e: F.when(e["is_punct"], e["ch"]).when(e["n_digits"] == 0, "word").when(e["n_letters"] == 0, "number").otherwise("mixed"))
    share = lambda s, k: F.size(F.filter(s, lambda x: x == k)) / F.greatest(F.size(s), F.lit(1))
    x, y = kinds(a), kinds(b)
    return F.lit(1.0) - F.aggregate(F.transform(F.array_distinct(y), lambda k: F.least(share(x, k), share(y, k))), F.lit(0.0), lambda s, v: s + v)


def describe_io(before: Column, after: Column) -> Column:
    """Classes of characters that go, come and change case from input to output, by counts."""
    count = lambda c, p: F.regexp_count(c, F.lit(p))
    out = []
    for name, p in CLASSES.items():
        a, b = count(before, p), count(after, p)
        out += [F.when(a > b, F.lit(f"delete:{name}")), F.when(b > a, F.lit(f"insert:{name}"))]
    out.append(F.when((F.lower(before) == F.lower(after)) & (before != after), F.lit("update:case")))
    return F.filter(F.array(*out), lambda x: x.isNotNull())


def char_class(c: str) -> str:
    return "lower" if "a" <= c <= "z" else "upper" if "A" <= c <= "Z" else "digit" if "0" <= c <= "9" else "blank" if c == " " else "punct"


def edit_script(before: str, after: str) -> list[str]:
    """The classes of a shortest edit script: characters deleted, inserted, and updated from one class to another.

    Replacing a character by its other case costs less than any other replacement, so that a case change is seen as one.
    """
    if len(before) * len(after) > 250_000:  # of long values, what they share at both ends is cut away first
        i = 0
        while i < min(len(before), len(after)) and before[i] == after[i]:
            i += 1
        before, after = before[i:], after[i:]
    n, m = len(before), len(after)
    step = lambda a, b: 0.0 if a == b else 0.5 if a.lower() == b.lower() else 1.5
    cost = [[float(j) for j in range(m + 1)]]
    for i in range(1, n + 1):
        row = [float(i)]
        for j in range(1, m + 1):
            row.append(min(cost[i - 1][j] + 1, row[j - 1] + 1, cost[i - 1][j - 1] + step(before[i - 1], after[j - 1])))
        cost.append(row)
    out, i, j = set(), n, m
    while i or j:
        if i and j and cost[i][j] == cost[i - 1][j - 1] + step(before[i - 1], after[j - 1]):
            if before[i - 1] != after[j - 1]:
                out.add(f"update:{char_class(before[i - 1])}>{char_class(after[j - 1])}")
            i, j = i - 1, j - 1
        elif i and cost[i][j] == cost[i - 1][j] + 1:
            out.add(f"delete:{char_class(before[i - 1])}")
            i -= 1
        else:
            out.add(f"insert:{char_class(after[j - 1])}")
            j -= 1
    return sorted(out)


def describe_io_aligned(before: Column, after: Column) -> Column:
    """The descriptor by alignment; null for a null on either side. Only example rows of tasks and indexed arguments come
    here, so the quadratic alignment meets short values."""

    @pandas_udf("array<string>")
    def run(batches: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for x, y in batches:
            yield pd.Series([None if a is None or b is None else edit_script(a, b) for a, b in zip(x, y)])

    return run(before, after)


DESCRIBE: dict[str, Callable[[Column, Column], Column]] = {"counts": describe_io, "align": describe_io_aligned}


def describe_functions(spark: SparkSession, index: DataFrame, support: float = 0.5, method: str = "counts", runs: DataFrame | None = None) -> DataFrame:
    """``(fn_id, path, token)``: the common descriptor of each function's members over its indexed arguments, tokens of at
    least half of its runs. ``runs(fn_id, input, path, value)`` adds results of functions that are not native."""
    def parts() -> Iterator[DataFrame]:
        for name in (*FUNCTIONS, *OPEN):
            yield index.where(F.col("fn_id") == name).select("fn_id", F.col("value").alias("input"), F.explode(opened(name, F.col("value"))).alias("path", "value"))
        if runs is not None:
            yield runs.select("fn_id", "input", "path", "value")

    importable(spark)
    own = materialize_all((p.distinct() for p in parts()), "runs").distinct()
    tokens = own.select("fn_id", "path", "input", F.explode(DESCRIBE[method](F.col("input"), F.col("value"))).alias("token"))
    n = own.groupBy("fn_id", "path").agg(F.count_distinct("input").alias("n"))
    kept = tokens.groupBy("fn_id", "path", "token").agg(F.count_distinct("input").alias("c")).join(n, ["fn_id", "path"]).where(F.col("c") >= F.lit(support) * F.col("n"))
    return kept.select("fn_id", "path", "token")


def _by_op(tokens: str) -> list[Column]:
    return [F.filter(tokens, lambda x, op=op: x.startswith(op)) for op in ("delete", "insert", "update")]


def rank_by_io(examples: DataFrame, descriptors: DataFrame, k: int, method: str = "counts") -> DataFrame:
    """Score: mean overlap of the deleted, inserted and updated classes; higher is better.

    Tasks and members are collapsed to distinct descriptors before they meet, of which there are at most as many as sets
    of classes, whatever the number of functions.
    """
    task = examples.where("split = 'train' and input is not null and output is not null")
    task = task.select("task_id", F.explode(DESCRIBE[method](F.col("input"), F.col("output"))).alias("token")).groupBy("task_id").agg(F.sort_array(F.collect_set("token")).alias("t"))
    fn = descriptors.groupBy("fn_id", "path").agg(F.sort_array(F.collect_set("token")).alias("f"))

    def overlap(a: Column, b: Column) -> Column:
        union = F.size(F.array_union(a, b))
        return F.when(union == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / union)

    score = sum((overlap(a, b) for a, b in zip(_by_op("t"), _by_op("f"))), F.lit(0.0)) / 3
    met = task.select("t").distinct().crossJoin(fn.select("f").distinct()).select("t", "f", score.alias("score"))
    both = task.join(met, "t").join(fn, "f").groupBy("task_id", "fn_id").agg(F.max("score").alias("score"))
    return _top(both, F.col("score").desc(), k, "iodiff")


def rank_by_ratio(examples: DataFrame, k: int) -> DataFrame:
    """Score of a unit conversion: how far its results are from the outputs, in units of their last place; lower is better.

    Two rows of a task bound the slope from both sides, and a conversion is a candidate if its slope and offset fit all
    train rows. The conversions are a fixed list, broadcast whatever the number of tasks.
    """
    number = "^-?[0-9]{1,12}(?:[.][0-9]{1,6})?$"
    rows = examples.where("split = 'train'").select("task_id", F.when(F.col("input").rlike(number), F.col("input").try_cast("double")).alias("x"), F.when(F.col("output").rlike(number), F.col("output")).alias("y"))
    rows = rows.withColumn("half", F.pow(F.lit(10.0), -F.greatest(F.lit(0), F.length("y") - F.coalesce(F.nullif(F.instr("y", "."), F.lit(0)), F.length("y")))) / 2)
    whole = rows.groupBy("task_id").agg(F.count_if(F.col("x").isNull() | F.col("y").isNull()).alias("bad"), F.collect_list(F.struct("x", F.col("y").try_cast("double").alias("y"), "half")).alias("rows")).where("bad = 0")
    units = F.broadcast(conversion_table(examples.sparkSession).select("fn_id", F.col("slope").cast("double").alias("a"), F.col("offset").cast("double").alias("b")))
    off = F.transform("rows", lambda r: F.abs(r["x"] * F.col("a") + F.col("b") - r["y"]) / r["half"])
    fit = whole.join(units, F.abs(F.get("rows", F.lit(0))["x"] * F.col("a") + F.col("b") - F.get("rows", F.lit(0))["y"]) <= F.get("rows", F.lit(0))["half"] * 1.000001)
    score = fit.select("task_id", "fn_id", F.array_max(off).alias("score")).where("score <= 1.000001")
    return _top(score, F.col("score").asc(), k, "ratio")


def rank_none(examples: DataFrame, index: DataFrame) -> DataFrame:
    """The baseline without ranking: every function of the index for every task."""
    every = examples.select("task_id").distinct().crossJoin(index.select("fn_id").distinct())
    return _top(every.withColumn("score", F.lit(0.0)), F.col("score").asc(), 1 << 30, "none")


#: Rankers by name: ``(examples, index, descriptors, k) -> (task_id, fn_id, score, rank, ranker)``. Others can be added.
RANKERS: dict[str, Callable[[DataFrame, DataFrame, DataFrame, int], DataFrame]] = {
    "pattern": lambda ex, index, desc, k: rank_by_pattern(ex, index, k),
    "iodiff": lambda ex, index, desc, k: rank_by_io(ex, desc, k),
    "ratio": lambda ex, index, desc, k: rank_by_ratio(ex, k),
    "none": lambda ex, index, desc, k: rank_none(ex, index),
}


def _top(score: DataFrame, order: Column, k: int, ranker: str) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("task_id").orderBy(order, "fn_id"))
    return score.withColumn("rank", rank).where(F.col("rank") <= k).withColumn("ranker", F.lit(ranker))


def rank_l1(*candidates: DataFrame) -> DataFrame:
    """The union of what each ranker puts in its top K, with the best rank."""
    out = candidates[0]
    for c in candidates[1:]:
        out = out.unionByName(c)
    return out.groupBy("task_id", "fn_id").agg(F.min("rank").alias("rank"))


def topk_curve(candidates: DataFrame, solved: DataFrame, ks: list[int]) -> DataFrame:
    """Share of the solvable tasks whose solving function is within the first K, for each K and ranker.

    ``solved(task_id, functions, solved)`` may have several programs of a task; the one that needs the fewest functions
    counts. Tasks that the input alone solves are not among them.
    """
    right = solved.where("solved and size(functions) > 0").select("task_id", F.sha2(F.array_join("functions", ","), 256).alias("p"), F.explode("functions").alias("fn_id")).distinct()
    first = right.join(candidates, ["task_id", "fn_id"], "left").groupBy("task_id", "p").agg(F.max(F.coalesce("rank", F.lit(1 << 30))).alias("first")).groupBy("task_id").agg(F.min("first").alias("first"))
    k = F.explode(F.array(*[F.lit(x) for x in ks])).alias("k")
    return first.select("first", k).groupBy("k").agg(F.avg((F.col("first") <= F.col("k")).cast("double")).alias("share"))


def rank_l2(programs: DataFrame, method: str = "complexity") -> DataFrame:
    """Programs of a task by ascending complexity, or by description length; ties by fewer characters of
    constants, then the function's first-level rank."""
    order = F.col("complexity") if method == "complexity" else F.col("bits")
    return programs.where("program is not null").withColumn("rank", F.row_number().over(Window.partitionBy("task_id").orderBy(order, "constants", "l1_rank", "program")))

