"""Programs: trees that are run on example rows by the driver and on whole columns as native expressions."""

from __future__ import annotations

import json
import math
import re
from dataclasses import dataclass
from decimal import ROUND_HALF_UP, Decimal, localcontext

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Field:
    """An intermediate column: the input itself (``$in``) or an attribute of a function's result."""

    path: str

    def value(self, env: dict) -> str | None:
        return env.get(self.path)

    def column(self, env: dict[str, Column]) -> Column:
        return env[self.path]


@dataclass(frozen=True)
class Const:
    text: str

    def value(self, env: dict) -> str:
        return self.text

    def column(self, env: dict[str, Column]) -> Column:
        return F.lit(self.text)


@dataclass(frozen=True)
class Concat:
    parts: tuple

    def value(self, env: dict) -> str | None:
        out = [p.value(env) for p in self.parts]
        return None if None in out else "".join(out)

    def column(self, env: dict[str, Column]) -> Column:
        return F.concat(*[p.column(env) for p in self.parts])


class Unary:
    """An operator on the value of another program: ``on`` is what it does to a string."""

    def value(self, env: dict) -> str | None:
        s = self.src.value(env)
        return None if s is None else self.on(s)


@dataclass(frozen=True)
class Sub(Unary):
    """``length`` characters from ``start`` (from 0; negative: from the end); no length: the rest."""

    src: object
    start: int
    length: int | None

    def on(self, s: str) -> str | None:
        if self.start < 0 and len(s) < -self.start:
            return None
        rest = s[self.start :]
        return rest if self.length is None else rest[: self.length]

    def column(self, env: dict[str, Column]) -> Column:
        s = self.src.column(env)
        cut = F.substring(s, F.lit(self.start + 1 if self.start >= 0 else self.start), F.lit(1 << 30 if self.length is None else self.length))
        return cut if self.start >= 0 else F.when(F.length(s) >= -self.start, cut)


@dataclass(frozen=True)
class Pick(Unary):
    """The ``k``-th piece between delimiters, from 1, or from the end if negative."""

    src: object
    delim: str
    k: int

    def on(self, s: str) -> str | None:
        parts = s.split(self.delim)
        i = self.k - 1 if self.k > 0 else len(parts) + self.k
        return parts[i] if 0 <= i < len(parts) else None

    def column(self, env: dict[str, Column]) -> Column:
        parts = F.split(self.src.column(env), f"\\Q{self.delim}\\E", -1)
        return F.get(parts, F.lit(self.k - 1)) if self.k > 0 else F.get(parts, F.size(parts) + self.k)


@dataclass(frozen=True)
class Case(Unary):
    src: object
    mode: str

    def on(self, s: str) -> str:
        return s.upper() if self.mode == "upper" else s.lower() if self.mode == "lower" else " ".join(w[:1].upper() + w[1:].lower() for w in s.split(" "))

    def column(self, env: dict[str, Column]) -> Column:
        return {"upper": F.upper, "lower": F.lower, "title": F.initcap}[self.mode](self.src.column(env))


@dataclass(frozen=True)
class Strip(Unary):
    """Leave out a class of characters: ends' blanks, runs of blanks, or all of a class."""

    src: object
    cls: str
    CLASSES = {"ends": "^ +| +$", "runs": "(?<= ) +", "nondigits": "[^0-9]", "digits": "[0-9]", "punct": "[^A-Za-z0-9 ]", "blanks": " ", "zeros": "^0+(?=.)", "vowels": "[AEIOUaeiou]"}

    def on(self, s: str) -> str:
        return re.sub(self.CLASSES[self.cls], "", s)

    def column(self, env: dict[str, Column]) -> Column:
        return F.regexp_replace(self.src.column(env), self.CLASSES[self.cls], "")


#: What both evaluators take for a number, and its greatest length before the point and after it.
NUMBER = "^-?[0-9]{1,14}(?:[.][0-9]*)?$"
PLACES = 6


def _number(text: str | None, places: int) -> Decimal | None:
    if text is None or not re.fullmatch(NUMBER[1:-1], text, re.ASCII):
        return None
    with localcontext() as c:
        c.prec = 80
        return Decimal(text).quantize(Decimal(1).scaleb(-places), ROUND_HALF_UP)


def _plain(y: Decimal, digits: int) -> str:
    with localcontext() as c:
        c.prec = 80
        y = y.quantize(Decimal(1).scaleb(-digits), ROUND_HALF_UP)
        return format(y if y else abs(y), "f")


@dataclass(frozen=True)
class Affine:
    """``a * x + b`` rounded half up to ``digits`` places, in decimals that are exact in both evaluators.

    ``x`` counts to six places; ``a`` has at most 16 digits, and ``b`` no more places than the product.
    """

    src: object
    a: str
    b: str
    digits: int

    @staticmethod
    def fits(a: str, b: str) -> bool:
        places = len(a.partition(".")[2])
        return len(a.lstrip("-").replace(".", "")) <= 16 and len(b.partition(".")[2]) <= PLACES + places and abs(Decimal(b)) < 10**14

    def value(self, env: dict) -> str | None:
        x = _number(self.src.value(env), PLACES)
        if x is None:
            return None
        with localcontext() as c:
            c.prec = 80
            return _plain(x * Decimal(self.a) + Decimal(self.b), self.digits)

    def column(self, env: dict[str, Column]) -> Column:
        s = self.src.column(env)
        x = F.when(s.rlike(NUMBER), s.try_cast(f"decimal({14 + PLACES},{PLACES})"))
        a = Decimal(self.a)
        places, whole = -a.as_tuple().exponent if a.as_tuple().exponent < 0 else 0, len(a.as_tuple().digits)
        product = x * F.lit(a).cast(f"decimal({max(whole, places, 1)},{places})")
        value = product + F.lit(Decimal(self.b)).cast(f"decimal({15 + PLACES + places if 15 + PLACES + places < 38 else 37},{PLACES + places})")
        return F.round(value, self.digits).cast(f"decimal({min(38, 32 + self.digits)},{self.digits})").cast("string")


@dataclass(frozen=True)
class Round(Unary):
    """A number of up to 12 places, as functions give it, rounded half up to ``digits`` places."""

    src: object
    digits: int

    def on(self, s: str) -> str | None:
        x = _number(s, 12)
        return None if x is None else _plain(x, self.digits)

    def column(self, env: dict[str, Column]) -> Column:
        s = self.src.column(env)
        x = F.when(s.rlike(NUMBER), s.try_cast("decimal(26,12)"))
        return F.round(x, self.digits).cast(f"decimal({15 + self.digits},{self.digits})").cast("string")


@dataclass(frozen=True)
class Pad(Unary):
    src: object
    width: int
    ch: str

    def on(self, s: str) -> str:
        return s.rjust(self.width, self.ch)

    def column(self, env: dict[str, Column]) -> Column:
        s = self.src.column(env)
        return F.when(F.length(s) >= self.width, s).otherwise(F.lpad(s, self.width, self.ch))


#: Mappings of up to so many pairs are carried inside a program; larger ones are joined when it is applied.
CARRIED = 1000


@dataclass(frozen=True)
class Lookup:
    """A mapping applied to a value: by the pairs it carries, or by name where the environment has its look-ups."""

    src: object
    name: str
    pairs: tuple[tuple[str, str], ...] = ()

    @property
    def path(self) -> str:
        """Where the environment has what a join found for this look-up."""
        return f"$map.{self.name}"

    def value(self, env: dict) -> str | None:
        pairs = dict(self.pairs) if self.pairs else env.get(self.path) or {}
        return pairs.get(self.src.value(env))

    def column(self, env: dict[str, Column]) -> Column:
        if not self.pairs:
            return env[self.path]
        table = F.create_map(*[F.lit(x) for pair in self.pairs for x in pair])
        return F.try_element_at(table, self.src.column(env))


def fields(program) -> set[str]:
    """Paths that a program reads."""
    if isinstance(program, Field):
        return {program.path}
    if isinstance(program, Concat):
        return set().union(*map(fields, program.parts))
    return fields(program.src) if hasattr(program, "src") else set()


def lookups(program) -> list:
    """Look-ups of a program by name, inner ones first."""
    if isinstance(program, Concat):
        return [x for p in program.parts for x in lookups(p)]
    inner = lookups(program.src) if hasattr(program, "src") else []
    return [*inner, program] if isinstance(program, Lookup) and not program.pairs else inner


def functions_of(program) -> list[str]:
    """Functions that a program calls; a shifted time is a parser and a member with a learned parameter."""
    out = set()
    for p in fields(program):
        if not p.startswith("$in"):
            fn = p.split(".")[0]
            out |= {"date", fn} if fn.startswith("date+") else {fn}
    return sorted(out)


def complexity(program) -> int:
    """Function calls and operators; a concatenation of any length counts once, like a look-up or a call. Of a numeric fit
    the product, the sum and the rounding count, as far as there are any."""
    calls = len(functions_of(program))

    def operators(p) -> int:
        if isinstance(p, (Field, Const)):
            return 0
        if isinstance(p, Concat):
            return 1 + sum(map(operators, p.parts))
        if isinstance(p, Affine):
            return (p.a != "1") + (p.b != "0") + 1 + operators(p.src)
        return 1 + operators(p.src)

    return calls + operators(program)


def constant_characters(program) -> int:
    if isinstance(program, Const):
        return len(program.text)
    if isinstance(program, Concat):
        return sum(map(constant_characters, program.parts))
    if isinstance(program, Affine):
        return len(program.a) + len(program.b) + constant_characters(program.src)
    return constant_characters(program.src) if hasattr(program, "src") else 0


def description_bits(program) -> float:
    """Length of a program as operators of five bits and constants of seven bits a character."""
    return 5.0 * complexity(program) + 7.0 * constant_characters(program) + math.log2(1 + len(fields(program)))


def to_json(program) -> str:
    def plain(p):
        if isinstance(p, Concat):
            return {"op": "Concat", "parts": [plain(x) for x in p.parts]}
        return {"op": type(p).__name__} | {k: plain(v) if hasattr(v, "value") else v for k, v in p.__dict__.items()}

    return json.dumps(plain(program))


def from_json(text: str):
    kinds = {c.__name__: c for c in (Field, Const, Concat, Sub, Pick, Case, Strip, Affine, Round, Pad, Lookup)}

    def build(d):
        d = dict(d)
        op = d.pop("op")
        if op == "Concat":
            return Concat(tuple(build(x) for x in d["parts"]))
        if op == "Lookup":
            d["pairs"] = tuple(tuple(p) for p in d["pairs"])
        return kinds[op](**{k: build(v) if isinstance(v, dict) else v for k, v in d.items()})

    return build(json.loads(text))


def to_sql(program, name: str) -> str:
    """A program of the input alone as an SQL expression over the column ``name``."""
    text = lambda t: "'" + t.replace("\\", "\\\\").replace("'", "\\'") + "'"
    if isinstance(program, Field) and program.path == "$in":
        return name
    if isinstance(program, Const):
        return text(program.text)
    if isinstance(program, Concat):
        return f"concat({', '.join(to_sql(p, name) for p in program.parts)})"
    src = to_sql(program.src, name) if hasattr(program, "src") else None
    if isinstance(program, Sub) and src:
        cut = f"substring({src}, {program.start + 1 if program.start >= 0 else program.start}, {1 << 30 if program.length is None else program.length})"
        return cut if program.start >= 0 else f"case when length({src}) >= {-program.start} then {cut} end"
    if isinstance(program, Pick) and src:
        parts = f"split({src}, {text(chr(92) + 'Q' + program.delim + chr(92) + 'E')}, -1)"
        return f"get({parts}, {program.k - 1})" if program.k > 0 else f"get({parts}, size({parts}) - {-program.k})"
    if isinstance(program, Case) and src:
        return f"{ {'upper': 'upper', 'lower': 'lower', 'title': 'initcap'}[program.mode] }({src})"
    if isinstance(program, Strip) and src:
        return f"regexp_replace({src}, {text(Strip.CLASSES[program.cls])}, '')"
    if isinstance(program, Pad) and src:
        return f"case when length({src}) >= {program.width} then {src} else lpad({src}, {program.width}, {text(program.ch)}) end"
    raise ValueError(f"no SQL for {type(program).__name__}")
