"""Programs from a few examples: a recursive greedy search over intermediate columns."""

from __future__ import annotations

import re
import time
from collections.abc import Iterator
from datetime import datetime
from decimal import Decimal
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from exemplar.functions.catalog import SHIFTED, environment, shift_time, time_members
from exemplar.plans.program import CARRIED, NUMBER, Affine, Case, Concat, Const, Field, Lookup, Pad, Pick, Round, Strip, Sub, complexity, constant_characters, fields, from_json, functions_of, lookups, to_json

DELIMITERS = (" ", ",", ", ", "-", "/", ".", "@", ":", "_", "#", "(", ")", "|", "?", "=")
BEAM, DEPTH = 6, 8


def _values(program, envs: list[dict]) -> tuple[str, ...] | None:
    out = tuple(program.value(e) for e in envs)
    return None if None in out else out


class Units(dict):
    """Programs by the strings that they produce; ``cost`` has the complexity of each."""

    def __init__(self, known: Units | None = None):
        super().__init__(known or {})
        self.cost: dict[tuple[str, ...], int] = dict(known.cost) if known is not None else {}

    def put(self, made: tuple[str, ...], program, cost: int) -> None:
        if made not in self or cost < self.cost[made]:
            self[made], self.cost[made] = program, cost


def units(envs: list[dict], known: Units | None = None) -> Units:
    """Unit operators over all intermediate columns: the simplest program for each vector of produced strings.

    ``known`` has those of the input itself, worked out before; then only the other columns are looked at.
    """
    found = Units(known)

    def add(p, base: tuple[str, ...] | None = None) -> tuple[str, ...] | None:
        v = _values(p, envs) if base is None else tuple([p.on(x) for x in base])
        if v is None or None in v or "" in v:
            return None
        found.put(v, p, depth[0])
        return v

    # Operators above the column that is looked at, and the calls below it.
    depth = [0]
    paths = [*(["$in"] if known is None else []), *sorted(p for p in envs[0] if not p.startswith("$") or p[:3] == "$in" and p != "$in")]
    for path in paths:
        f = Field(path)
        calls = depth[0] = len(functions_of(f))
        v = add(f)
        if v is None:
            continue
        if path.startswith("convert_"):
            depth[0] = calls + 1
            for digits in range(7):
                add(Round(f, digits), v)
            continue
        bases = [(f, v, calls)]
        depth[0] = calls + 1
        if all(len(x) <= 200 for x in v):
            for d in DELIMITERS:
                least = min(x.count(d) for x in v)
                if least:
                    for k in [*range(1, min(least + 1, 5) + 1), *range(-min(least + 1, 4), 0)]:
                        p = Pick(f, d, k)
                        if (w := add(p, v)) is not None:
                            bases.append((p, w, calls + 1))
            depth[0] = calls + 2
            for p, inner, _ in list(bases)[1:]:
                for d in DELIMITERS:
                    if all(d in x for x in inner):
                        for k in (1, 2, -1):
                            if (w := add(q := Pick(p, d, k), inner)) is not None:
                                bases.append((q, w, calls + 2))
        seen = set()
        for p, v, below in bases:
            if v in seen:  # a simpler piece gave the same strings
                continue
            seen.add(v)
            depth[0] = below + 1
            for mode in ("upper", "lower", "title"):
                add(Case(p, mode), v)
            for cls in Strip.CLASSES:
                depth[0] = below + 1
                if (w := add(q := Strip(p, cls), v)) is not None and path == "$in":
                    depth[0] = below + 2
                    for mode in ("lower", "upper", "title"):
                        add(Case(q, mode), w)
            depth[0] = below + 1
            if all(len(x) < 10 for x in v):
                for width in range(min(map(len, v)) + 1, 11):
                    for ch in "0 *":
                        add(Pad(p, width, ch), v)
            longest = max(map(len, v))
            for n in range(1, min(7, longest + 1)):
                w = add(Sub(p, 0, n), v)
                add(Sub(p, -n, None), v)
                add(Sub(p, n, None), v)
                if w is not None:
                    depth[0] = below + 2
                    for mode in ("upper", "lower"):
                        add(Case(Sub(p, 0, n), mode), w)
                    depth[0] = below + 1
                for start in range(1, min(12, longest)) if path == "$in" or p is f else ():
                    add(Sub(p, start, n), v)
    return found


def _simplest(lo: Fraction, hi: Fraction) -> str:
    """The decimal with the fewest places in a closed interval."""
    for places in range(0, 9):
        scale = 10**places
        n = -((-lo.numerator * scale) // lo.denominator)
        if Fraction(n, scale) <= hi:
            return format(Decimal(n).scaleb(-places), "f")
    return format(Decimal(lo.numerator) / Decimal(lo.denominator), ".8f")


def fit_affine(envs: list[dict], outputs: list[str]) -> Iterator[Affine]:
    """``a x + b`` through the examples: slopes and offsets that rounding leaves open are taken as simple as possible."""
    if not all(re.fullmatch(r"-?[0-9]+(\.[0-9]+)?", y) for y in outputs):
        return
    digits = max(len(y.partition(".")[2]) for y in outputs)
    # Just under half a unit: which way an exact half goes depends on the sign.
    ys, half = [Fraction(y) for y in outputs], Fraction(999_999, 2_000_000 * 10**digits)
    results = [Field(p) for p in sorted(envs[0]) if not p.startswith(("$", "convert_"))]
    for src in (Field("$in"), Strip(Field("$in"), "nondigits"), *(Pick(Field("$in"), " ", k) for k in (1, -1)), *results):
        v = _values(src, envs)
        # Plain numbers only: a digest may read like a power of ten that never ends.
        if v is None or not all(re.fullmatch(NUMBER[1:-1], x, re.ASCII) for x in v):
            continue
        xs = [Fraction(x) for x in v]
        found = None
        if all(xs):
            # Without an offset the ratios alone leave the narrower interval.
            lo = max(min((y - half) / x, (y + half) / x) for x, y in zip(xs, ys))
            hi = min(max((y - half) / x, (y + half) / x) for x, y in zip(xs, ys))
            found = (_simplest(lo, hi), "0") if lo <= hi else None
        if found is None:
            found = _line(xs, ys, half)
        if found and Affine.fits(*found):
            p = Affine(src, *found, digits)
            if all(p.value(e) == y for e, y in zip(envs, outputs)):
                yield p


def _line(xs: list[Fraction], ys: list[Fraction], half: Fraction) -> tuple[str, str] | None:
    """The simplest slope that all pairs of points allow, and the simplest offset for it."""
    pairs = [(i, j) for i in range(len(xs)) for j in range(len(xs)) if xs[i] > xs[j]]
    if not pairs:
        return None
    lo = max((ys[i] - ys[j] - 2 * half) / (xs[i] - xs[j]) for i, j in pairs)
    hi = min((ys[i] - ys[j] + 2 * half) / (xs[i] - xs[j]) for i, j in pairs)
    if lo > hi:
        return None
    a = _simplest(lo, hi)
    b_lo, b_hi = max(y - half - Fraction(a) * x for x, y in zip(xs, ys)), min(y + half - Fraction(a) * x for x, y in zip(xs, ys))
    if b_lo > b_hi:
        return None
    return a, "0" if b_lo <= 0 <= b_hi else _simplest(b_lo, b_hi)


def infer_shift(before: list[str | None], after: list[str | None]) -> str | None:
    """The learned parameter of a point in time: what the inverse members, the difference in seconds or in months, give
    for every example alike. ``10800s`` or ``1m``; None without one."""
    try:
        pairs = [tuple(datetime.strptime(x, "%Y-%m-%d %H:%M:%S") for x in p) for p in zip(before, after)]
    except (TypeError, ValueError):
        return None
    steps = {int((b - a).total_seconds()) for a, b in pairs}
    if len(steps) == 1:
        return f"{steps.pop()}s"
    months = {(b.year - a.year) * 12 + b.month - a.month for a, b in pairs}
    if len(months) == 1 and all(shift_time(a, f"{n}m") == b for n in months for a, b in pairs):
        return f"{months.pop()}m"
    return None


class Search:
    """One task's search; ``units`` are worked out once and shared by all residuals.

    A mapping, ``$map.<name>`` in the environments, is tried wherever a unit is: in each step the look-up of a unit's
    value is a piece like any other, so the residual becomes a task for the pre-images.
    """

    def __init__(self, envs: list[dict], known: Units | None = None):
        self.envs = envs
        self.units = units(envs, known)
        for name in sorted({k.removeprefix("$map.") for e in envs for k in e if k.startswith("$map.")}):
            tables = [e.get(f"$map.{name}") or {} for e in envs]
            for made, program in list(self.units.items()):
                image = tuple(t.get(m) for t, m in zip(tables, made))
                if None not in image and "" not in image and not isinstance(program, Lookup):
                    new, cost = Lookup(program, name), self.units.cost[made] + 1
                    self.units.put(image, new, cost)
                    for mode in ("upper", "lower", "title"):
                        q = Case(new, mode)
                        self.units.put(tuple(q.value(e) for e in envs), q, cost + 1)
        cost = self.units.cost
        self.ordered = sorted(self.units.items(), key=lambda x: (-sum(map(len, x[0])), cost[x[0]]))
        self.seen: dict[tuple[str, ...], list] = {}

    def useful(self, outputs: list[str]) -> bool:
        """Whether some piece that does not come from the input alone is in all outputs."""
        if all(re.fullmatch(r"-?[0-9]+(\.[0-9]+)?", y) for y in outputs):
            return True
        return any(fields(p) != {"$in"} or isinstance(p, Lookup) for made, p in self.units.items() if all(m in y for m, y in zip(made, outputs)))

    def parts(self, rest: tuple[str, ...], depth: int) -> list | None:
        """Pieces whose concatenation gives the residual outputs."""
        if not any(rest):
            return []
        if len(set(rest)) == 1 and not any(c.isalnum() for c in rest[0]):
            return [Const(rest[0])]  # marks between the pieces, also where some value happens to have them
        if rest in self.units:
            return [self.units[rest]]
        if rest in self.seen:
            return self.seen[rest]
        best = [Const(rest[0])] if len(set(rest)) == 1 and len(rest[0]) <= 40 else None
        self.seen[rest] = best
        if depth <= 0 or "" in rest:
            return best
        tried = 0
        for made, program in self.ordered:
            if not all(m in r for m, r in zip(made, rest)):
                continue
            if best is not None and len(made[0]) < 2:
                break
            tried += 1
            at = [r.index(m) for m, r in zip(made, rest)]
            left = self.parts(tuple(r[:i] for r, i in zip(rest, at)), depth - 1)
            if left is not None:
                right = self.parts(tuple(r[i + len(m) :] for r, i, m in zip(rest, at, made)), depth - 1)
                if right is not None:
                    best = [*left, program, *right]
                    break
            if tried >= BEAM:
                break
        self.seen[rest] = best
        return best

    def programs(self, outputs: list[str]) -> list:
        """Consistent programs, simplest first."""
        out = []
        goal = tuple(outputs)
        if goal in self.units:
            out.append(self.units[goal])
        out += fit_affine(self.envs, outputs)
        parts = self.parts(goal, DEPTH)
        if parts:
            out.append(parts[0] if len(parts) == 1 else Concat(tuple(parts)))
        out = [p for p in out if is_consistent(p, self.envs, outputs)]
        return sorted(dict.fromkeys(out), key=lambda p: (complexity(p), constant_characters(p), to_json(p)))


def is_consistent(program, envs: list[dict], outputs: list[str]) -> bool:
    return all(program.value(e) == y for e, y in zip(envs, outputs))


def _shared(envs: list[dict]) -> list[dict]:
    """Environments cut to the columns that all rows have; mappings stay."""
    common = set.intersection(*({k for k, v in e.items() if v is not None} for e in envs))
    return [{k: v for k, v in e.items() if k in common or k.startswith("$map.")} for e in envs]


def synthesize(envs: list[dict], outputs: list[str], functions: bool = True, mappings: dict[str, dict[str, str]] | None = None) -> list:
    """Programs that reproduce all examples; without ``functions`` only the input itself is an intermediate column.

    All columns are searched at the same time, as if every function had been run; see ``programs_by_function``.
    """
    if not functions:
        envs = [{"$in": e["$in"]} for e in envs]
    carried = {f"$map.{n}": t for n, t in (mappings or {}).items()} if functions else {}
    found = Search([e | carried for e in _shared(envs)]).programs(outputs)
    return [_carrying(p, mappings or {}) for p in found]


def _carrying(program, mappings: dict[str, dict[str, str]]):
    """The program with the pairs of small mappings in its look-ups."""
    if isinstance(program, Concat):
        return Concat(tuple(_carrying(p, mappings) for p in program.parts))
    if not hasattr(program, "src"):
        return program
    parts = {k: v for k, v in program.__dict__.items()} | {"src": _carrying(program.src, mappings)}
    if isinstance(program, Lookup) and len(mappings.get(program.name, ())) <= CARRIED:
        parts["pairs"] = tuple(sorted(mappings.get(program.name, {}).items()))
    return type(program)(**parts)


def programs_by_function(rows: list[dict], outputs: list[str], by_function: dict[str, list[dict]], after: list[str | None], maps: list[dict] | None = None) -> Iterator[tuple[str | None, object, float]]:
    """``(function, program, seconds)`` as programs are found: of the input alone, then of each function by its rank.

    ``rows`` are the inputs' environments, ``by_function`` those of each function's results, ``after`` the points in
    time that the outputs tell. If no function alone gives a program, all are searched together.
    """
    began = time.perf_counter()
    base = [r | m for r, m in zip(rows, maps or [{}] * len(rows))]
    plain = Search(_shared(base))
    known = units(rows)
    found = False

    def tried(fn: str | None, search: Search) -> Iterator[tuple[str | None, object, float]]:
        for p in search.programs(outputs):
            yield fn, p, time.perf_counter() - began

    yield from tried(None, plain)
    for fn, envs in by_function.items():
        own = [b | e for b, e in zip(base, envs)]
        if fn == "date":
            step = infer_shift([e.get("date.stamp") for e in envs], after)
            if step not in (None, "0s"):
                moved = f"{SHIFTED}{step}"
                # Of the moved time's members alone: the input tells the time before.
                times = [shift_time(datetime.strptime(e["date.stamp"], "%Y-%m-%d %H:%M:%S"), step) for e in envs]
                for x in tried(fn, Search([{f"{moved}.{k}": v for k, v in time_members(t).items()} for t in times])):
                    found = True
                    yield x
        search = Search(_shared(own), known)
        if search.useful(outputs):
            for x in tried(fn, search):
                found = found or fields(x[1]) != {"$in"}
                yield x
    if not found and len(by_function) > 1:
        merged = [dict(b) for b in base]
        for envs in by_function.values():
            for m, e in zip(merged, envs):
                m |= e
        yield from tried("*", Search(_shared(merged), known))


def synthesize_exhaustive(envs: list[dict], outputs: list[str]) -> list:
    """Every unit, and every concatenation of a unit, a constant and a unit: the yardstick of the greedy search."""
    known = units(envs)
    out = [known[tuple(outputs)]] if tuple(outputs) in known else []
    for made, p in known.items():
        if all(y.startswith(m) for m, y in zip(made, outputs)):
            rests = [y[len(m) :] for m, y in zip(made, outputs)]
            for cut in range(0, min(map(len, rests)) + 1):
                if len({r[:cut] for r in rests}) == 1 and (tail := tuple(r[cut:] for r in rests)) in known:
                    out.append(Concat((p, Const(rests[0][:cut]), known[tail]) if cut else (p, known[tail])))
    return out


def to_column(program, value: Column, given: dict[str, Column] | None = None) -> Column:
    """The program over a column, as one native expression."""
    return program.column(environment(value, fields(program), given) | (given or {}))


def apply_program(df: DataFrame, program, input_col: str, out: str = "output", mappings: DataFrame | None = None, given: dict[str, Column] | None = None) -> DataFrame:
    """Fill a column with a program's results, null where it does not apply.

    A projection without shuffle or Python; a look-up by name is a left join with the pairs of its mapping, which Spark
    broadcasts only below its size limit. ``given`` has the columns of functions that are not native.
    """
    given, columns = dict(given or {}), df.columns
    for k, x in enumerate(lookups(program)):
        key = to_column(x.src, F.col(input_col), given)
        table = mappings.where(F.col("map_id") == x.name).select(F.col("lhs").alias(f"_lhs{k}"), F.col("rhs").alias(f"_rhs{k}"))
        df = df.withColumn(f"_key{k}", key).join(table, F.col(f"_key{k}") == F.col(f"_lhs{k}"), "left")
        given[x.path] = F.col(f"_rhs{k}")
    return df.select(*[c for c in columns if c != out], to_column(program, F.col(input_col), given).alias(out))


def with_environment(examples: DataFrame) -> DataFrame:
    """``examples`` with ``env map<string,string>``: every attribute of every function's result on the input."""
    from exemplar.functions.catalog import FUNCTIONS, OPEN, opened

    maps = [opened(f, F.col("input")) for f in (*FUNCTIONS, *OPEN)]
    pairs = F.flatten(F.filter(F.array(F.array(F.struct(F.lit("$in").alias("key"), F.col("input").alias("value"))), *[F.map_entries(m) for m in maps]), lambda x: x.isNotNull()))
    return examples.withColumn("env", F.map_from_entries(F.filter(pairs, lambda p: p["value"].isNotNull())))


def learn_program(examples: DataFrame, functions: bool = True, mappings: dict[str, dict[str, str]] | None = None):
    """The simplest program for the few example pairs ``(input, output)`` of one task, or None: what running all native
    functions gives. The pairs come to the driver, as they are what a user filled in."""
    rows = with_environment(examples.select("input", "output")).withColumn("after", environment(F.col("output"), {"date.stamp"})["date.stamp"]).collect()
    envs, outputs = [{k: v for k, v in r.env.items()} for r in rows], [r.output for r in rows]
    if functions:
        step = infer_shift([e.get("date.stamp") for e in envs], [r.after for r in rows])
        if step not in (None, "0s"):
            moved = [time_members(shift_time(datetime.strptime(e["date.stamp"], "%Y-%m-%d %H:%M:%S"), step)) for e in envs]
            shifted = synthesize([{f"{SHIFTED}{step}.{k}": v for k, v in m.items()} for m in moved], outputs)
            if shifted:
                return shifted[0]
    found = synthesize(envs, outputs, functions, mappings)
    return found[0] if found else None


def learn_rows(examples: DataFrame):
    """The simplest program for pairs ``(inputs array<string>, output)``: rows of several cells to one.

    The second input is the column ``$in2``, and its results are under ``2:``, and so on. Null if nothing fits.
    """
    rows = [(list(r.inputs), r.output) for r in examples.select("inputs", "output").collect()]
    spark, envs = examples.sparkSession, [{} for _ in rows]
    for k in range(max(len(i) for i, _ in rows)):
        cells = spark.createDataFrame([(n, i[k]) for n, (i, _) in enumerate(rows) if k < len(i)], "n int, input string")
        for r in with_environment(cells).collect():
            envs[r.n] |= {(p if not k else f"$in{k + 1}" if p == "$in" else f"{k + 1}:{p}"): v for p, v in r.env.items()}
    found = Search(_shared(envs)).programs([y for _, y in rows])
    return found[0] if found else None


def apply_rows(df: DataFrame, program, inputs: list[str], out: str = "output") -> DataFrame:
    """Fill a column from several others by a program of :func:`learn_rows`."""
    given: dict[str, Column] = {}
    for p in fields(program):
        if p.startswith("$in") and p != "$in":
            given[p] = F.col(inputs[int(p[3:]) - 1])
        elif p[0].isdigit() and ":" in p:
            k, path = p.split(":", 1)
            given[p] = environment(F.col(inputs[int(k) - 1]), {path})[path]
    return apply_program(df, program, inputs[0], out, given=given)


def program_of(text: str):
    return from_json(text)
