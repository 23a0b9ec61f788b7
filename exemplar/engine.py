"""The engine: an index of functions, and tasks solved by ranking, running, synthesizing and ranking again."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.functions.catalog import FUNCTIONS, OPEN, environment, opened
from exemplar.functions.pattern import pattern_signature
from exemplar.functions.units import conversion_table, converted
from exemplar.operators import codeindex, mapping, rank
from exemplar.operators.entropy import union_all
from exemplar.operators.services import Service, call_service
from exemplar.operators.synthesis import apply_program, is_consistent, programs_by_function
from exemplar.plans.program import complexity, constant_characters, description_bits, fields, functions_of, to_json
from exemplar.storage import importable, materialize, materialize_all

SOLVED = "task_id string, system string, program string, complexity int, l2_rank int, bits double, constants int, l1_rank int, functions array<string>, found_ms double, solved boolean"
RANKED = ("pattern", "iodiff", "ratio")


@dataclass(frozen=True)
class Engine:
    """What is searched: native functions, unit conversions, functions of code, services and mappings.

    ``code(repo_id, path, license, source)``, ``services`` and ``mappings(map_id, lhs, rhs)`` are a user's; :meth:`register`
    adds to them, and what was added is searched at once. Nothing here depends on the columns that programs are applied
    to: ranking and running touch the rows of tasks and the index.
    """

    spark: SparkSession
    code: DataFrame | None = None
    services: tuple[Service, ...] = ()
    mappings: DataFrame | None = None
    examples: DataFrame | None = None
    _made: dict = field(default_factory=dict, compare=False, repr=False)

    def register(self, kind: str, what) -> Engine:
        """An engine that searches ``what`` too: ``code``, ``mapping`` and ``example`` tables, or a ``service``."""
        both = lambda a, b: b if a is None else a.unionByName(b)
        if kind == "service":
            return replace(self, services=(*self.services, what), _made={})
        name = {"code": "code", "mapping": "mappings", "example": "examples"}[kind]
        return replace(self, _made={}, **{name: both(getattr(self, name), what)})

    def _once(self, name: str, make) -> DataFrame:
        if name not in self._made:
            self._made[name] = materialize(make(), name)
        return self._made[name]

    def catalog(self) -> DataFrame:
        """``(fn_id, origin)`` of all functions of the index."""
        rows = [(f, "builtin") for f in (*FUNCTIONS, *OPEN)] + [(s.fn_id, "service") for s in self.services]
        out = self.spark.createDataFrame(rows, "fn_id string, origin string").unionByName(conversion_table(self.spark).select("fn_id", F.lit("conversion").alias("origin")))
        return out.unionByName(self.functions().select("fn_id", "origin")) if self.code is not None else out

    def functions(self) -> DataFrame:
        """Functions of code that can be called."""
        return self._once("functions", lambda: codeindex.invocable(self.code))

    def index(self) -> DataFrame:
        """The function-to-example index ``(fn_id, value, provenance)`` from all sources."""

        def make() -> DataFrame:
            out = rank.example_index(self.spark)
            if self.code is not None:
                known = codeindex.build_example_index(self.code).where(F.size("args") >= 1)
                own = self.functions().select("fn_id", F.regexp_replace("fn", "_(?:lifted_)?[0-9]+$", "").alias("parent"), "fn")
                direct = own.join(known.select("fn", F.get("args", F.lit(0)).alias("value"), F.array_join("provenance", ",").alias("provenance")), "fn").select("fn_id", "value", "provenance")
                # A function made from another takes what that one takes.
                derived = own.where("fn <> parent").join(known.select(F.col("fn").alias("parent"), F.get("args", F.lit(0)).alias("value")), "parent").select("fn_id", "value", F.lit("derived").alias("provenance"))
                out = out.unionByName(direct).unionByName(derived)
            for s in self.services:
                keys = s.table.select("key").distinct()
                shapes = keys.groupBy(pattern_signature(F.col("key")).alias("s")).agg(F.min("key").alias("value"))
                out = out.unionByName(shapes.select(F.lit(s.fn_id).alias("fn_id"), "value", F.lit("url").alias("provenance")))
            if self.examples is not None:
                out = out.unionByName(self.examples.select("fn_id", "value", "provenance"))
            return out.groupBy("fn_id", "value").agg(F.min("provenance").alias("provenance"))

        importable(self.spark)
        return self._once("index", make)

    def descriptors(self, method: str = "counts") -> DataFrame:
        """The common input-output descriptor of each member of each function, kept with the index."""

        def make() -> DataFrame:
            runs = None
            if self.code is not None:
                called = codeindex.call_functions(self.index().where("startswith(fn_id, 'code:')").select("fn_id", F.col("value").alias("input")), self.functions())
                runs = called.select("fn_id", "input", F.explode("env").alias("path", "value"))
            for s in self.services:
                known = self.index().where(F.col("fn_id") == s.fn_id).select("fn_id", F.col("value").alias("input"))
                one = call_service(known, s._replace(argument=lambda v: v)).select("fn_id", "input", F.explode("env").alias("path", "value"))
                runs = one if runs is None else runs.unionByName(one)
            return rank.describe_functions(self.spark, self.index(), method=method, runs=runs)

        return self._once(f"descriptors_{method}", make)

    def rank(self, examples: DataFrame, k: int, rankers: tuple[str, ...] = RANKED) -> DataFrame:
        """``(task_id, fn_id, score, rank, ranker)``: the top ``k`` of each ranker; ``none`` takes the whole catalogue."""
        return union_all([rank.rank_none(examples, self.catalog()) if r == "none" else rank.RANKERS[r](examples, self.index(), self.descriptors(), k) for r in rankers])

    def invoke(self, examples: DataFrame, candidates: DataFrame) -> DataFrame:
        """``(task_id, fn_id, row_idx, env map<path, value>)``: candidate functions run on the inputs of their tasks.

        Each native function is a projection of the rows that asked for it; conversions are one projection for all of
        them; functions of code run in a box, services are joined. Failed calls and empty results give no row.
        """
        wanted = examples.select("task_id", "row_idx", "input").where("input is not null").join(candidates.select("task_id", "fn_id").distinct(), "task_id")
        wanted = materialize(wanted, "calls")
        keep = ["task_id", "fn_id", "row_idx", "env"]
        native = wanted.where(F.col("fn_id").isin(*FUNCTIONS, *OPEN)).select("fn_id").distinct().collect()

        def parts() -> Iterator[DataFrame]:
            units = wanted.join(F.broadcast(conversion_table(self.spark)), "fn_id")
            entry = F.create_map(F.concat("fn_id", F.lit(".value")), converted(F.col("input"), F.col("slope"), F.col("offset")))
            yield units.withColumn("env", entry)
            for f in sorted(r.fn_id for r in native):
                yield wanted.where(F.col("fn_id") == f).withColumn("env", opened(f, F.col("input")))
            for s in self.services:
                yield call_service(wanted.where(F.col("fn_id") == s.fn_id), s)
            if self.code is not None:
                yield codeindex.call_functions(wanted.where("startswith(fn_id, 'code:')"), self.functions())

        own = (p.select("task_id", "fn_id", "row_idx", F.map_filter("env", lambda _, v: v.isNotNull()).alias("env")).where("size(env) > 0") for p in parts())
        return materialize_all(own, "results")

    def solve(self, examples: DataFrame, k: int = 40, rankers: tuple[str, ...] = RANKED, functions: bool = True, system: str = "full", keep: int | None = 5) -> DataFrame:
        """Programs of every task of ``examples(task_id, row_idx, input, output, split)``, one group per task.

        Rank, take the top ``k`` of each ranker, run them, search each one's results, rank the programs. Programs come
        from the train rows; ``solved`` says whether one reproduces every test row. A task has a handful of rows and its
        candidates a few values each, so a group stays small whatever the number of tasks. Tasks with a null output in a
        train row, or without rows, have no program.
        """
        importable(self.spark)
        after = environment(F.col("output"), {"date.stamp"})["date.stamp"]
        # What follows are tables that were written, each by a plan of its own: one plan of all is more than a driver with
        # a small heap can hold.
        rows = materialize(examples.select("task_id", "row_idx", "input", "output", "split", after.alias("after")), "rows")
        long = rows.select("task_id", F.lit("row").alias("kind"), "row_idx", "input", "output", "split", "after", F.lit(None).cast("string").alias("fn_id"), F.lit(0).alias("rank"), F.lit(None).cast("map<string,string>").alias("env"))
        none = [F.lit(None).cast("string").alias(c) for c in ("input", "output", "split", "after")]
        if functions:
            ranked = materialize(rank.rank_l1(materialize_all((self.rank(examples, k, (r,)) for r in rankers), "ranked", 1)), "candidates")
            run = materialize(self.invoke(examples, ranked).join(ranked, ["task_id", "fn_id"]), "intermediates")
            long = long.unionByName(run.select("task_id", F.lit("fn").alias("kind"), "row_idx", *none, "fn_id", "rank", "env"))
            if self.mappings is not None:
                long = long.unionByName(self._pairs(examples, run).select("task_id", F.lit("map").alias("kind"), F.lit(None).cast("int").alias("row_idx"), *none, F.col("map_id").alias("fn_id"), F.lit(0).alias("rank"), "env"))

        def one(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
            own = group[group.kind == "row"].sort_values("row_idx")
            train, test = own[own.split == "train"], own[own.split == "test"]
            maps = {f"$map.{r.fn_id}": dict(r.env) for r in group[group.kind == "map"].itertuples()}
            ranks: dict[str | None, int] = {None: 0, "*": 1 << 20}
            results: dict[str, dict[int, dict]] = {}
            calls = group[group.kind == "fn"].sort_values(["rank", "fn_id"])
            for r in calls.itertuples():
                ranks[r.fn_id] = int(r.rank)
                results.setdefault(r.fn_id, {})[int(r.row_idx)] = dict(r.env)
            base = lambda part: [{"$in": x} for x in part.input]
            idx = [int(i) for i in train.row_idx]
            by_function = {f: [e.get(i, {}) for i in idx] for f, e in results.items() if all(i in e for i in idx)}
            found: dict = {}
            if len(train) and train.output.notna().all() and train.input.notna().all():
                for fn, p, took in programs_by_function(base(train), train.output.tolist(), by_function, [a if isinstance(a, str) else None for a in train.after], [maps] * len(train)):
                    found.setdefault(p, (ranks.get(fn, 0), took))
            held = []
            for i, e in zip(test.row_idx, base(test)):
                for env in results.values():
                    e |= env.get(int(i), {})
                held.append(_with_shifts(e | maps, found))
            order = sorted(found, key=lambda p: (complexity(p), constant_characters(p), found[p][0], to_json(p)))[:keep]
            out = []
            for n, p in enumerate(order, 1):
                ok = len(test) > 0 and is_consistent(p, held, test.output.tolist())
                out.append((key[0], system, to_json(p), complexity(p), n, description_bits(p), constant_characters(p), found[p][0], functions_of(p), 1000 * found[p][1], bool(ok)))
            if not out:
                out.append((key[0], system, None, None, 1, None, None, None, [], None, False))
            return pd.DataFrame(out, columns=[c.split()[0] for c in SOLVED.split(", ")])

        return long.groupBy("task_id").applyInPandas(one, SOLVED)

    def _pairs(self, examples: DataFrame, run: DataFrame) -> DataFrame:
        """``(task_id, map_id, env)``: the pairs of each mapping that can matter to a task."""
        cut = lambda c: F.filter(F.split(c, "[^\\p{L}\\p{N}_ ]+| {2,}"), lambda x: x != "")
        words = lambda c: F.filter(F.split(c, "[^\\p{L}\\p{N}_#]+"), lambda x: x != "")
        stretches = lambda c: F.array_distinct(F.concat(F.array(c), F.transform(cut(c), lambda x: F.trim(x)), words(c)))
        # A right side may stand in the output in another case.
        cases = lambda a: F.array_distinct(F.concat(a, *[F.transform(a, f) for f in (lambda x: F.upper(x), lambda x: F.lower(x), lambda x: F.initcap(x))]))
        values = run.groupBy("task_id", "row_idx").agg(F.flatten(F.collect_list(F.map_values("env"))).alias("values"))
        texts = examples.where("input is not null and output is not null").select("task_id", "row_idx", "input", "output").join(values, ["task_id", "row_idx"], "left")
        before = F.array_distinct(F.concat(stretches(F.col("input")), F.coalesce("values", F.array().cast("array<string>"))))
        texts = materialize(texts.select("task_id", "row_idx", before.alias("before"), cases(stretches(F.col("output"))).alias("after")), "texts")
        blooms = self._once("blooms", lambda: mapping.build_blooms(self.mappings))
        pairs = materialize(mapping.relevant_pairs(texts, self.mappings, blooms), "relevant")
        pairs = pairs.groupBy("task_id", "map_id", "lhs").agg(F.min("rhs").alias("rhs"))
        return pairs.groupBy("task_id", "map_id").agg(F.map_from_entries(F.collect_list(F.struct("lhs", "rhs"))).alias("env"))

    def iter_programs(self, examples: DataFrame, **options) -> Iterator[tuple]:
        """Programs as tasks are done, one partition's results at a time, without waiting for all."""
        yield from self.solve(examples, **options).toLocalIterator(prefetchPartitions=True)

    def learn(self, pairs: DataFrame, **options):
        """The best program for the example pairs ``(input, output)`` of one task, or None."""
        from exemplar.plans.program import from_json

        # The pairs that a user filled in.
        rows = [("task", i, r.input, r.output, "train") for i, r in enumerate(pairs.select("input", "output").collect())]
        task = self.spark.createDataFrame(rows, "task_id string, row_idx int, input string, output string, split string")
        top = self.solve(task, **options).where("l2_rank = 1").first()
        return from_json(top.program) if top is not None and top.program else None

    def apply(self, df: DataFrame, program, input_col: str, out: str = "output") -> DataFrame:
        """Fill a column with a program's results: native where its functions are, a join for each service and mapping it
        uses, and Arrow batches into a box for functions of code."""
        importable(self.spark)
        given: dict[str, Column] = {}
        columns = df.columns
        paths = fields(program)
        for i, s in enumerate(s for s in self.services if any(p.startswith(f"{s.fn_id}.") for p in paths)):
            df = call_service(df, s, input_col, f"_svc{i}")
            given |= {p: F.try_element_at(F.col(f"_svc{i}"), F.lit(p)) for p in paths if p.startswith(f"{s.fn_id}.")}
        for i, fn_id in enumerate(sorted({p.split(".")[0] for p in paths if p.startswith("code:")})):
            called = codeindex.call_column(self.functions(), fn_id)
            df = df.withColumn(f"_code{i}", called(F.col(input_col)))
            given |= {p: F.try_element_at(F.from_json(f"_code{i}", "map<string,string>"), F.lit(p)) for p in paths if p.startswith(f"{fn_id}.")}
        return apply_program(df, program, input_col, out, self.mappings, given).select(*[c for c in columns if c != out], out)

    def profile(self, df: DataFrame, column: str) -> DataFrame:
        """``(shape, n, share, example)`` of a filled column, for a user to look over: a null has the shape null, and
        shapes with a small share are the outliers. One aggregation by pattern."""
        counts = df.groupBy(pattern_signature(F.col(column)).alias("shape")).agg(F.count("*").alias("n"), F.min(column).alias("example"))
        total = counts.agg(F.sum("n").alias("total"))
        return counts.join(F.broadcast(total)).select("shape", "n", (F.col("n") / F.col("total")).alias("share"), "example")


def _with_shifts(env: dict, programs) -> dict:
    """An environment with the members of shifted times that programs read."""
    from datetime import datetime

    from exemplar.functions.catalog import SHIFTED, shift_time, time_members

    for step in {p.split(".")[0].removeprefix(SHIFTED) for q in programs for p in fields(q) if p.startswith(SHIFTED)}:
        stamp = env.get("date.stamp")
        if stamp:
            moved = time_members(shift_time(datetime.strptime(stamp, "%Y-%m-%d %H:%M:%S"), step))
            env |= {f"{SHIFTED}{step}.{k}": v for k, v in moved.items()}
    return env


def latency(results: DataFrame) -> DataFrame:
    """Mean, median and 95th percentile of the time from the start of a task's search to its first right program."""
    first = results.where("solved").groupBy("system", "task_id").agg(F.min("found_ms").alias("ms"))
    return first.groupBy("system").agg(F.count("*").alias("n_tasks"), F.avg("ms").alias("mean_ms"), F.percentile("ms", 0.5).alias("p50_ms"), F.percentile("ms", 0.95).alias("p95_ms"))


def response_time(engine: Engine, examples: DataFrame, ks: list[int]) -> DataFrame:
    """``(k, n_candidates, seconds, solved)``: wall time of ranking, running and synthesizing all tasks at each cut-off."""
    rows = []
    for k in ks:
        began = time.perf_counter()
        done = materialize(engine.solve(examples, k=k), "answers")
        took = time.perf_counter() - began
        n = rank.rank_l1(engine.rank(examples, k)).count()
        rows.append((k, n, took, done.where("l2_rank = 1 and solved").count()))
    return engine.spark.createDataFrame(rows, "k int, n_candidates long, seconds double, solved long")


def execution_rate(engine: Engine, calls: DataFrame) -> DataFrame:
    """``(origin, n_calls, seconds, per_second)``: calls ``(fn_id, input)`` finished within the time they took."""
    rows = []
    for origin in ("builtin", "conversion", "code"):
        own = materialize(calls.join(engine.catalog().where(F.col("origin") == origin), "fn_id").select("fn_id", "input"), "calls")
        inputs = own.select("input").distinct().select(F.lit("t").alias("task_id"), F.monotonically_increasing_id().alias("row_idx"), "input")
        wanted = own.select(F.lit("t").alias("task_id"), "fn_id").distinct()
        began = time.perf_counter()
        done = engine.invoke(inputs, wanted).count() if origin != "code" else codeindex.call_functions(own, engine.functions()).count()
        took = time.perf_counter() - began
        rows.append((origin, done, took, done / took if took else math.inf))
    return engine.spark.createDataFrame(rows, "origin string, n_calls long, seconds double, per_second double")
