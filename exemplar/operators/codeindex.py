"""Code analysis: functions, the arguments they are called with, and new functions made from old ones."""

from __future__ import annotations

import ast
import json
import subprocess
import sys
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

#: Small source files of our own over the domains of the engine.
SNIPPETS = [
    ("r1", "dates.py", "MIT License", "def leap(text):\n    year = int(text[:4])\n    rest = year % 4\n    return rest == 0\n\n\ndef main():\n    day = '2015-04-03'\n    return leap(day)\n\n\ndef fixed():\n    stamp = '2015-06-01'\n    year = int(stamp[:4])\n    return year % 4 == 0\n"),
    ("r1", "test_dates.py", "MIT License", "from dates import leap\n\n\ndef test_years():\n    for value in ['2000-01-01', '1999-12-31']:\n        check(value)\n\n\ndef check(value):\n    return len(value) == 10\n"),
    ("r2", "units.py", "Apache License 2.0", "def to_cm(inches):\n    return float(inches) * 2.54\n\n\ndef area(width, height, unit):\n    return to_cm(width) * to_cm(height)\n\n\ndef main():\n    a = '12'\n    return area(a, '3', 'cm')\n"),
    ("r2", "names.py", "Apache License 2.0", "def last_name(full):\n    parts = full.split(' ')\n    return parts[-1]\n\n\nclass Person:\n    def __init__(self):\n        self.name = 'Ann Carter'\n\n    def short(self):\n        return last_name(self.name)\n\n\ndef main():\n    return last_name('Mary Ann Jones')\n"),
    ("r2", "test_units.py", "Apache License 2.0", "import unittest\nfrom units import to_cm\n\n\nclass TestUnits(unittest.TestCase):\n    def test_inches(self):\n        for x in ['1', '2.5']:\n            self.assertTrue(to_cm(x) > 0)\n"),
    ("r3", "bad.py", "GPL", "def forever(x):\n    while True:\n        pass\n\n\ndef many(a, b, c, d, e):\n    return a\n\n\ndef main():\n    return open('/etc/hosts')\n"),
    ("r4", "text.py", "BSD License", "import re\n\n\ndef slug(text):\n    return re.sub('[^a-z0-9]+', '-', text.lower()).strip('-')\n\n\ndef rot13(text):\n    out = ''\n    for c in text:\n        if 'a' <= c <= 'z':\n            c = chr((ord(c) - 97 + 13) % 26 + 97)\n        elif 'A' <= c <= 'Z':\n            c = chr((ord(c) - 65 + 13) % 26 + 65)\n        out += c\n    return out\n\n\ndef swap_case(text):\n    return text.swapcase()\n\n\ndef sorted_letters(text):\n    return ''.join(sorted(text.lower().replace(' ', '')))\n\n\ndef main():\n    return [slug('A Title, Here'), rot13('Hello'), swap_case('aB'), sorted_letters('small thing')]\n"),
    ("r4", "numerals.py", "BSD License", "ONES = {'I': 1, 'V': 5, 'X': 10, 'L': 50, 'C': 100, 'D': 500, 'M': 1000}\n\n\ndef roman_value(text):\n    total = 0\n    for a, b in zip(text, text[1:] + 'I'):\n        total += ONES[a] if ONES[a] >= ONES[b] else -ONES[a]\n    return total if text[-1] != 'I' or len(text) else 0\n\n\ndef from_base(text):\n    return {'bin': int(text, 2), 'oct': int(text, 8)}\n\n\ndef hex_value(text):\n    return int(text, 16)\n\n\ndef digits_sum(text):\n    return sum(int(c) for c in text)\n\n\ndef main():\n    return [roman_value('XIV'), roman_value('MMXV'), from_base('101'), hex_value('ff'), digits_sum('4096')]\n"),
    ("r5", "geo.py", "MIT License", "import math\n\n\nclass Angle:\n    def __init__(self, text):\n        self.degrees = float(text)\n        self.whole = int(abs(self.degrees))\n        self.minutes = int(abs(self.degrees) % 1 * 60)\n\n    def sign(self):\n        return 'S' if self.degrees < 0 else 'N'\n\n    def radians(self):\n        return round(math.radians(self.degrees), 2)\n\n\ndef angle(text):\n    return Angle(text)\n\n\ndef main():\n    return [angle('-12.75'), angle('48.2')]\n"),
    ("r5", "colours.py", "MIT License", "import colorsys\n\n\ndef parts(text):\n    h = text.lstrip('#')\n    r, g, b = int(h[0:2], 16), int(h[2:4], 16), int(h[4:6], 16)\n    hue = colorsys.rgb_to_hsv(r / 255, g / 255, b / 255)[0]\n    return {'r': r, 'g': g, 'b': b, 'grey': round((r + g + b) / 3), 'hue': round(hue * 360)}\n\n\ndef main():\n    return parts('#0a0b0c')\n"),
    ("r6", "counting.py", "Apache License 2.0", "def ordinal(text):\n    n = int(text)\n    if 10 < n % 100 < 14:\n        return text + 'th'\n    return text + {1: 'st', 2: 'nd', 3: 'rd'}.get(n % 10, 'th')\n\n\ndef vowels(text):\n    return sum(c in 'aeiouAEIOU' for c in text)\n\n\ndef words(text):\n    parts = text.split()\n    return {'count': len(parts), 'longest': max(parts, key=len), 'first': parts[0]}\n\n\ndef scientific(text):\n    return '%.0e' % float(text)\n\n\ndef main():\n    return [ordinal('21'), vowels('a vowel'), words('two words'), scientific('40960')]\n"),
]
ALLOWED = ("apache", "bsd", "mit")
#: Names that code of others may not use, and the modules that it may import besides those of its own repository.
DENIED = {"open", "exec", "eval", "__import__", "compile", "input", "getattr", "setattr", "delattr", "globals", "locals", "vars", "breakpoint", "memoryview", "help", "exit", "quit"}
MODULES = ("math", "re", "datetime", "string", "json", "html", "unicodedata", "decimal", "fractions", "calendar", "colorsys", "urllib.parse", "base64", "binascii", "textwrap", "itertools", "functools", "collections", "statistics", "unittest", "typing", "time")


def corpus(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(SNIPPETS, "repo_id string, path string, license string, source string")


def _over_files(files: DataFrame, schema: str, rows_of) -> DataFrame:
    """Rows that each file gives by itself: narrow, and as parallel as the files."""
    names = [f.split()[0] for f in schema.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for f in b.itertuples():
                try:
                    tree = ast.parse(f.source)
                except SyntaxError:
                    continue
                out += [(f.repo_id, f.path, *r) for r in rows_of(tree, f)]
            yield pd.DataFrame(out, columns=names)

    return files.mapInPandas(run, schema)


def _functions(tree: ast.Module) -> list[tuple[str, ast.FunctionDef]]:
    out = [(n.name, n) for n in tree.body if isinstance(n, ast.FunctionDef)]
    for c in [n for n in tree.body if isinstance(n, ast.ClassDef)]:
        out += [(f"{c.name}.{n.name}", n) for n in c.body if isinstance(n, ast.FunctionDef)]
    return out


def extract_functions(files: DataFrame) -> DataFrame:
    def rows(tree: ast.Module, f) -> list[tuple]:
        return [(name, len([a for a in n.args.args if a.arg != "self"]), ast.unparse(n)) for name, n in _functions(tree)]

    return _over_files(files, "repo_id string, path string, fn string, arity int, source string", rows)


def _constants_in(n: ast.FunctionDef) -> list[tuple[str, list[str]]]:
    """Calls with their arguments, where literals follow through straight assignments and loops over literal lists."""
    known: dict[str, list[str]] = {}
    found: list[tuple[str, list[str]]] = []

    def literal(e: ast.expr) -> list[str] | None:
        if isinstance(e, ast.Constant) and isinstance(e.value, (str, int, float)):
            return [str(e.value)]
        return known.get(e.id) if isinstance(e, ast.Name) else None

    def visit(body: list[ast.stmt]) -> None:
        for s in body:
            if isinstance(s, ast.For) and isinstance(s.target, ast.Name) and isinstance(s.iter, (ast.List, ast.Tuple)):
                values = [v for e in s.iter.elts for v in literal(e) or ()]
                known[s.target.id] = values
                visit(s.body)
                continue
            for c in ast.walk(s):
                if isinstance(c, ast.Call) and isinstance(c.func, ast.Name) and c.args:
                    args = [literal(a) for a in c.args]
                    if None not in args:
                        for k in range(max(map(len, args))):
                            found.append((c.func.id, [a[min(k, len(a) - 1)] for a in args]))
            if isinstance(s, (ast.If, ast.While, ast.With, ast.Try)):
                visit([x for part in ("body", "orelse", "finalbody") for x in getattr(s, part, [])])
                continue
            if isinstance(s, ast.Assign) and len(s.targets) == 1 and isinstance(s.targets[0], ast.Name):
                value = literal(s.value)
                known.pop(s.targets[0].id, None)
                if value is not None:
                    known[s.targets[0].id] = value

    visit(n.body)
    return found


def propagate_constants(files: DataFrame) -> DataFrame:
    """``example_index`` rows of calls whose arguments are literals or come from literals."""

    def rows(tree: ast.Module, f) -> list[tuple]:
        return [(fn, args, "static") for _, n in _functions(tree) for fn, args in _constants_in(n)]

    return _over_files(files, "repo_id string, path string, fn string, args array<string>, provenance string", rows).distinct()


def lift_constants(files: DataFrame) -> DataFrame:
    """A function for each text or number literal of a body, with it as its parameter and known good argument."""

    class Lift(ast.NodeTransformer):
        def __init__(self, value):
            self.value = value

        def visit_Constant(self, node: ast.Constant):  # noqa: N802
            return ast.copy_location(ast.Name("lifted", ast.Load()), node) if node.value == self.value and type(node.value) is type(self.value) else node

    def rows(tree: ast.Module, f) -> list[tuple]:
        out = []
        for name, n in _functions(tree):
            doc = ast.get_docstring(n, clean=False)
            literals = {(type(c.value).__name__, c.value) for c in ast.walk(n) if isinstance(c, ast.Constant) and type(c.value) in (str, int, float) and c.value != doc}
            for k, (_, value) in enumerate(sorted(((t, v) for t, v in literals if t != "str" or len(v) > 1), key=lambda x: (x[0] != "str", *x))):
                new = Lift(value).visit(ast.parse(ast.unparse(n)).body[0])
                new.name = f"{n.name}_lifted_{k + 1}"
                new.args.args = [*new.args.args, ast.arg("lifted")]
                out.append((new.name, name, [str(value)], ast.unparse(ast.fix_missing_locations(new))))
        return out

    return _over_files(files, "repo_id string, path string, fn string, parent string, args array<string>, source string", rows)


def _reads(s: ast.AST) -> set[str]:
    grown = {x.target.id for x in ast.walk(s) if isinstance(x, ast.AugAssign) and isinstance(x.target, ast.Name)}
    return grown | {x.id for x in ast.walk(s) if isinstance(x, ast.Name) and isinstance(x.ctx, ast.Load)}


def _writes(s: ast.AST) -> set[str]:
    return {x.id for x in ast.walk(s) if isinstance(x, ast.Name) and isinstance(x.ctx, ast.Store)}


def slice_intermediates(files: DataFrame) -> DataFrame:
    """For each intermediate variable, the function that returns it and runs only what it depends on.

    A statement that writes a variable still needed is kept whole, be it an assignment to one or several names, an
    augmented one, a loop or a branch, and what it reads is needed then. Statements after the variable's last write and
    those it does not depend on go; returns in front of it stay.
    """

    def rows(tree: ast.Module, f) -> list[tuple]:
        out = []
        for name, n in _functions(tree):
            body = [s for s in n.body if not (isinstance(s, ast.Expr) and isinstance(s.value, ast.Constant))]
            last = {v: i for i, s in enumerate(body) for v in sorted(_writes(s)) if not isinstance(s, ast.Return)}
            for k, (target, i) in enumerate(sorted(last.items(), key=lambda x: (x[1], x[0]))):
                need, kept = {target}, []
                for s in reversed(body[: i + 1]):
                    if _writes(s) & need:
                        plain = isinstance(s, ast.Assign) and all(isinstance(t, ast.Name) for t in s.targets)
                        need = (need - _writes(s) if plain else need) | _reads(s)
                        kept.insert(0, s)
                new = ast.parse(ast.unparse(n)).body[0]
                new.name, new.body = f"{n.name}_{k + 1}", [*kept, ast.Return(ast.Name(target, ast.Load()))]
                out.append((new.name, name, ast.unparse(ast.fix_missing_locations(new))))
        return out

    return _over_files(files, "repo_id string, path string, fn string, parent string, source string", rows)


#: Runs in a process of its own: no new file or socket can be opened, nothing written, time and memory are limited.
_BOX = """
import builtins, importlib, io, json, resource, sys, types
task = json.loads(sys.stdin.read())
known = {m: importlib.import_module(m) for m in task["modules"]}
names = [n for n in dir(builtins) if n not in task["denied"]]
own = {}
def guarded(name, globals=None, locals=None, fromlist=(), level=0):
    if name in own:
        return load(name)
    if name not in known:
        raise ImportError(name)
    return known[name] if fromlist else known[name.split(".")[0]] if name.split(".")[0] in known else types.SimpleNamespace()
space_builtins = {n: getattr(builtins, n) for n in names} | {"__import__": guarded, "print": lambda *a, **k: None}
def load(name):
    m = own[name]
    if isinstance(m, str):
        own[name] = space = types.ModuleType(name)
        space.__dict__["__builtins__"] = space_builtins
        exec(compile(m, name, "exec"), space.__dict__)
        watch(space)
    return own[name]
seen = []
def wrap(name, f):
    def inner(*a, **k):
        seen.append([name, [str(x) for x in a if isinstance(x, (str, int, float))]])
        return f(*a, **k)
    return inner
def watch(space):
    if task["mode"] != "trace":
        return
    for n, f in list(space.__dict__.items()):
        if isinstance(f, types.FunctionType) and f.__module__ == space.__name__:
            space.__dict__[n] = wrap(n, f)
        elif isinstance(f, type) and f.__module__ == space.__name__:
            for m, g in list(f.__dict__.items()):
                if isinstance(g, types.FunctionType) and not m.startswith("__"):
                    setattr(f, m, (lambda g, label: lambda self, *a: (seen.append([label, [str(x) for x in a]]), g(self, *a))[1])(g, n + "." + m))
def opened(x, depth=0):
    if x is None or depth > 2:
        return {}
    if isinstance(x, bool):
        return {"value": str(x).lower()}
    if isinstance(x, (str, int, float)):
        return {"value": str(x)}
    if isinstance(x, dict):
        pairs = [(str(k), v) for k, v in x.items()]
    elif isinstance(x, (list, tuple)):
        pairs = [(str(k), v) for k, v in enumerate(x)]
    else:
        pairs = [(k, v) for k, v in sorted(getattr(x, "__dict__", {}).items()) if not k.startswith("_")]
        for k in sorted(dir(type(x))):
            f = getattr(type(x), k)
            if isinstance(f, types.FunctionType) and not k.startswith("_") and f.__code__.co_argcount == 1:
                try:
                    pairs.append((k, f(x)))
                except Exception:
                    pass
    out = {}
    for k, v in pairs:
        for path, text in opened(v, depth + 1).items():
            out[k if path == "value" else k + "." + path] = text
    return out
resource.setrlimit(resource.RLIMIT_CPU, (task["seconds"], task["seconds"])); resource.setrlimit(resource.RLIMIT_AS, (1 << 30, 1 << 30))
resource.setrlimit(resource.RLIMIT_FSIZE, (0, 0)); resource.setrlimit(resource.RLIMIT_NOFILE, (0, 0))
out = []
own.update(task["files"])
for item in task["items"]:
    try:
        m = load(item["file"])
        if task["mode"] == "call":
            f = m.__dict__[item["fn"]]
            for x in item["inputs"]:
                try:
                    out.append(["ok", opened(f(*x))])
                except Exception as e:
                    out.append(["error", {"error": type(e).__name__}])
        elif len(item["entry"]) == 1:
            m.__dict__[item["entry"][0]]()
        else:
            c = m.__dict__[item["entry"][0]]
            getattr(c(item["entry"][1]) if item["kind"] == "unittest" and "TestCase" in [b.__name__ for b in c.__mro__] else c(), item["entry"][1])()
    except Exception as e:
        if task["mode"] == "call":
            out += [["error", {"error": type(e).__name__}]] * len(item["inputs"])
sys.stdout.write(json.dumps(out if task["mode"] == "call" else seen))
"""


def allowed(source: str) -> bool:
    """Whether code uses neither a denied name nor anything private; imports are looked at when they are made."""
    try:
        tree = ast.parse(source)
    except SyntaxError:
        return False
    for x in ast.walk(tree):
        if isinstance(x, ast.Name) and (x.id in DENIED or x.id.startswith("__")):
            return False
        if isinstance(x, ast.Attribute) and x.attr.startswith("_"):
            return False
    return True


def in_box(files: dict[str, str], items: list[dict], mode: str, timeout: float) -> list | None:
    """What a process of its own makes of the items; None if it ran out of time or ended otherwise."""
    task = {"files": {n: s for n, s in files.items() if allowed(s)}, "items": items, "mode": mode, "modules": MODULES, "denied": sorted(DENIED), "seconds": max(1, int(timeout))}
    try:
        done = subprocess.run([sys.executable, "-I", "-c", _BOX], input=json.dumps(task), capture_output=True, text=True, timeout=timeout)
        return json.loads(done.stdout)
    except (subprocess.TimeoutExpired, ValueError):
        return None


ENTRIES = ("main", "static0", "method0", "unittest")


def entry_points(files: DataFrame, entry_kinds: tuple[str, ...] = ENTRIES) -> DataFrame:
    """``(repo_id, path, kind, entry)``: main functions, other functions and methods without parameters, and tests."""

    def rows(tree: ast.Module, f) -> list[tuple]:
        out = []
        for n in tree.body:
            if isinstance(n, ast.FunctionDef) and not n.args.args:
                out.append(("main" if n.name == "main" else "unittest" if n.name.startswith("test") else "static0", [n.name]))
            if isinstance(n, ast.ClassDef):
                test = any("TestCase" in ast.unparse(b) for b in n.bases)
                out += [("unittest" if test and m.name.startswith("test") else "method0", [n.name, m.name]) for m in n.body if isinstance(m, ast.FunctionDef) and m.name != "__init__" and len(m.args.args) == 1]
        return [x for x in out if x[0] in entry_kinds]

    return _over_files(files, "repo_id string, path string, kind string, entry array<string>", rows)


def trace_arguments(files: DataFrame, entry_kinds: tuple[str, ...] = ENTRIES, timeout: float = 10.0) -> DataFrame:
    """Arguments seen when entry points run, in all files of a repository, so that a test's calls into another file count.

    Each entry point runs in a process of its own that can open no file or socket and has limits on time and memory; of
    one that fails or never ends what was seen is lost, and nothing else.
    """
    entries = entry_points(files, entry_kinds)

    def rows(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        sources = {r.path.removesuffix(".py"): r.source for r in own.itertuples()}
        out = []
        for r in own.itertuples():
            for e in r.entries if r.entries is not None else ():
                seen = in_box(sources, [{"file": r.path.removesuffix(".py"), "entry": list(e["entry"]), "kind": e["kind"]}], "trace", timeout)
                out += [(r.repo_id, r.path, fn, args, "dynamic") for fn, args in seen or [] if args]
        return pd.DataFrame(out, columns=["repo_id", "path", "fn", "args", "provenance"])

    listed = entries.groupBy("repo_id", "path").agg(F.collect_list(F.struct("kind", "entry")).alias("entries"))
    return files.select("repo_id", "path", "source").join(listed, ["repo_id", "path"], "left").groupBy("repo_id").applyInPandas(rows, "repo_id string, path string, fn string, args array<string>, provenance string").distinct()


def invocable(files: DataFrame) -> DataFrame:
    """``(fn_id, repo_id, path, fn, source, origin)`` of functions with one parameter: extracted, lifted and sliced ones,
    each with the source of its file, from files with a licence that allows it."""
    own = license_filter(files)
    plain = extract_functions(own).where("arity = 1 and not contains(fn, '.')").select("repo_id", "path", "fn", F.lit("").alias("extra"), F.lit("code").alias("origin"))
    arity = F.size(F.split(F.regexp_extract("source", "^def [^(]*\\(([^)]*)\\)", 1), ","))
    lifted = lift_constants(own).where(arity == 1).select("repo_id", "path", "fn", F.col("source").alias("extra"), F.lit("lifted").alias("origin"))
    sliced = slice_intermediates(own).where((arity == 1) & (F.regexp_extract("source", "^def [^(]*\\(([^)]*)\\)", 1) != "")).select("repo_id", "path", "fn", F.col("source").alias("extra"), F.lit("decomposed").alias("origin"))
    every = plain.unionByName(lifted).unionByName(sliced).join(own.select("repo_id", "path", F.col("source").alias("file")), ["repo_id", "path"])
    name = F.concat(F.lit("code:"), F.regexp_replace("path", "\\.py$", ""), F.lit("/"), "fn")
    return every.select(name.alias("fn_id"), "repo_id", "path", "fn", F.concat("file", F.lit("\n\n"), "extra").alias("source"), "origin").dropDuplicates(["fn_id"])


RESULT = "status string, env map<string,string>"


def call_functions(rows: DataFrame, catalog: DataFrame, timeout: float = 10.0) -> DataFrame:
    """``rows(fn_id, input, ..)`` with ``status`` (ok, error, timeout) and the opened result of running the function.

    A batch's calls of one function share a process; when it runs out of time its calls are made one by one, and those
    that do so again are ``timeout``. Nulls are not called: their status is ``null``.
    """
    joined = rows.join(catalog.select("fn_id", "fn", "source"), "fn_id")
    names = rows.columns

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            status, env = ["null"] * len(b), [{} for _ in range(len(b))]
            for (fn_id, fn, source), at in b.reset_index(drop=True).groupby(["fn_id", "fn", "source"]).indices.items():
                live = [i for i in at if b.input.iloc[i] is not None]
                inputs = [[b.input.iloc[i]] for i in live]
                got = in_box({"f": source}, [{"file": "f", "fn": fn, "inputs": inputs}], "call", timeout) if live else []
                if got is None or len(got) != len(live):
                    got = [(in_box({"f": source}, [{"file": "f", "fn": fn, "inputs": [x]}], "call", min(timeout, 2.0)) or [["timeout", {}]])[0] for x in inputs]
                for i, (s, members) in zip(live, got):
                    status[i] = s
                    env[i] = {f"{fn_id}.{k}": v for k, v in members.items()} if s == "ok" else {}
            yield b[names].assign(status=status, env=env)

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields)
    return joined.select(*names, "fn", "source").repartition("fn_id").mapInPandas(run, f"{fields}, {RESULT}")


def build_example_index(files: DataFrame) -> DataFrame:
    """The function-to-example index: static and dynamic arguments and lifted literals, without repetitions."""
    lifted = lift_constants(files).select("repo_id", "path", "fn", "args", F.lit("lifted").alias("provenance"))
    every = propagate_constants(files).unionByName(trace_arguments(files)).unionByName(lifted)
    return every.groupBy("fn", "args").agg(F.array_sort(F.collect_set("provenance")).alias("provenance"))


def validate(catalog: DataFrame, max_arity: int = 3) -> DataFrame:
    """Functions that can be called by a program and have few parameters."""
    return catalog.where(F.col("arity").between(1, max_arity))


def license_kind(text: Column) -> Column:
    """The permissive licence that a text names, or ``other``; null for a null text."""
    low = F.lower(text)
    kind = F.when(low.rlike("apache licen[sc]e|\\bapache\\b"), "apache").when(low.rlike("\\bmit\\b"), "mit").when(low.rlike("\\bbsd\\b"), "bsd").otherwise("other")
    return F.when(text.isNotNull(), kind)


def license_filter(files: DataFrame, allow: tuple[str, ...] = ALLOWED, log: DataFrame | None = None) -> DataFrame:
    """Rows with a permissive licence; with a usage ``log(fn_id)``, only functions that it has used at least once."""
    out = files.where(license_kind(F.col("license")).isin(*allow))
    return out if log is None else out.join(log.select("fn_id").distinct(), "fn_id", "left_semi")


def index_coverage(files: DataFrame) -> DataFrame:
    """Functions found, with arguments in the index, and valid with arguments."""
    fns = extract_functions(files)
    known = build_example_index(files).select("fn").distinct().withColumn("has", F.lit(True))
    out = fns.join(known, "fn", "left")
    return out.agg(F.count("*").alias("n_functions"), F.count_if(F.coalesce("has", F.lit(False))).alias("n_with_examples"), F.count_if(F.coalesce("has", F.lit(False)) & F.col("arity").between(1, 3)).alias("n_valid"))


def call_column(catalog: DataFrame, fn_id: str, timeout: float = 60.0):
    """A column function: the opened result of a function of code as a JSON object, one process for each Arrow batch."""
    r = catalog.where(F.col("fn_id") == fn_id).select("fn", "source").first()
    fn, source = r.fn, r.source

    @pandas_udf("string")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for b in batches:
            # Equal values of a batch are called once.
            distinct = [x for x in b.unique() if x is not None]
            got = in_box({"f": source}, [{"file": "f", "fn": fn, "inputs": [[x] for x in distinct]}], "call", timeout) if distinct else []
            if got is None:
                got = [(in_box({"f": source}, [{"file": "f", "fn": fn, "inputs": [[x]]}], "call", 2.0) or [["timeout", {}]])[0] for x in distinct]
            known = {x: json.dumps({f"{fn_id}.{k}": v for k, v in members.items()}) for x, (s, members) in zip(distinct, got) if s == "ok"}
            yield b.map(lambda x: known.get(x))

    return run
