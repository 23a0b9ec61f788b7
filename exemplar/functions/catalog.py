"""Functions of the index whose results are native columns: each opens its result into attributes."""

from __future__ import annotations

import calendar
from datetime import datetime, timedelta

from pyspark.sql import Column
from pyspark.sql import functions as F

from exemplar.functions.units import conversion_column, conversions

#: Forms of dates that are tried in order, with the shape that a value must have for each.
DATE_FORMS = [
    ("yyyy-MM-dd HH:mm:ss", "^[0-9]{4}-[0-9]{2}-[0-9]{2} [0-9]{2}:[0-9]{2}:[0-9]{2}$"),
    ("yyyy-MM-dd", "^[0-9]{4}-[0-9]{2}-[0-9]{2}$"),
    ("yyyy-MM-dd'T'HH:mm:ss", "^[0-9]{4}-[0-9]{2}-[0-9]{2}T[0-9]{2}:[0-9]{2}:[0-9]{2}$"),
    ("yyyy-MM-dd HH:mm", "^[0-9]{4}-[0-9]{2}-[0-9]{2} [0-9]{2}:[0-9]{2}$"),
    ("yyyy.MM.dd", "^[0-9]{4}\\.[0-9]{2}\\.[0-9]{2}$"),
    ("yyyy/MM/dd", "^[0-9]{4}/[0-9]{2}/[0-9]{2}$"),
    ("yyyyMMdd", "^(?:19|20)[0-9]{2}(?:0[1-9]|1[0-2])[0-3][0-9]$"),
    ("yyyy-MMM-dd HH:mm:ss", "^[0-9]{4}-[A-Za-z]{3}-[0-9]{2} [0-9:]{8}$"),
    ("yyyy-MMM-dd", "^[0-9]{4}-[A-Za-z]{3}-[0-9]{2}$"),
    ("d-MMM-yyyy", "^[0-9]{1,2}-[A-Z][a-z]{2}-[0-9]{4}$"),
    ("d-MMM-yy", "^[0-9]{1,2}-[A-Z][a-z]{2}-[0-9]{2}$"),
    ("M/d/yyyy", "^[0-9]{1,2}/[0-9]{1,2}/[0-9]{4}$"),
    ("M/d/yyyy HH:mm", "^[0-9]{1,2}/[0-9]{1,2}/[0-9]{4} [0-9]{2}:[0-9]{2}$"),
    ("M/d/yy", "^[0-9]{1,2}/[0-9]{1,2}/[0-9]{2}$"),
    ("d.M.yyyy", "^[0-9]{1,2}\\.[0-9]{1,2}\\.[0-9]{4}$"),
    ("MMMM d, yyyy", "^[A-Z][a-z]{3,8} [0-9]{1,2}, [0-9]{4}$"),
    ("MMM d, yyyy", "^[A-Z][a-z]{2} [0-9]{1,2}, [0-9]{4}$"),
    ("MMMM d, yyyy, HH:mm", "^[A-Z][a-z]{3,8} [0-9]{1,2}, [0-9]{4}, [0-9]{2}:[0-9]{2}$"),
    ("MMM d, yyyy, HH:mm", "^[A-Z][a-z]{2} [0-9]{1,2}, [0-9]{4}, [0-9]{2}:[0-9]{2}$"),
    ("d MMM yyyy", "^[0-9]{1,2} [A-Z][a-z]{2} [0-9]{4}$"),
    ("d MMMM yyyy", "^[0-9]{1,2} [A-Z][a-z]{3,8} [0-9]{4}$"),
]
WEEKDAY = "^[A-Z][a-z]{2,8}, (?=[0-9])"


def parse_date(value: Column) -> Column:
    """A timestamp from any of the known forms; a leading weekday is left out, since the parser takes none."""
    bare = F.regexp_replace(value, WEEKDAY, "")
    out = F.lit(None).cast("timestamp")
    for form, shape in reversed(DATE_FORMS):
        out = F.when(bare.rlike(shape), F.try_to_timestamp(bare, F.lit(form))).otherwise(out)
    return out


def _date(v: Column) -> dict[str, Column]:
    return time_attributes(parse_date(v))


def time_attributes(t: Column) -> dict[str, Column]:
    """What a point in time is opened into: its members and its methods without parameters."""
    f = lambda form: F.date_format(t, form)
    text = lambda c: c.cast("string")
    return {
        "year": f("yyyy"), "month": f("MM"), "day": f("dd"), "month_number": text(F.month(t)), "day_number": text(F.dayofmonth(t)), "month_name": f("MMMM"), "month_abbr": f("MMM"),
        "weekday": f("EEEE"), "weekday_abbr": f("EEE"), "iso": f("yyyy-MM-dd"), "time": f("HH:mm:ss"), "hour": f("HH"), "minute": f("mm"), "stamp": f("yyyy-MM-dd HH:mm:ss"), "long": f("EEEE, MMMM dd, yyyy"),
        "quarter": text(F.quarter(t)), "day_of_year": text(F.dayofyear(t)), "week": text(F.weekofyear(t)), "month_end": text(F.last_day(t)), "month_days": text(F.dayofmonth(F.last_day(t))),
        "epoch": text(F.unix_timestamp(t)), "epoch_days": text(F.unix_date(t.cast("date"))), "leap": text((F.year(t) % 4 == 0) & ((F.year(t) % 100 != 0) | (F.year(t) % 400 == 0))), "first": F.date_format(F.trunc(t, "month"), "yyyy-MM-dd"), "hour12": f("hh:mm a"), "decade": F.concat(text(F.floor(F.year(t) / 10) * 10), F.lit("s")), "short_year": f("yy"),
    }


def conv(v: Column, base: int, to: int) -> Column:
    """``F.conv`` of base 10 or 16, null where the number takes more than 64 bits, which is an error to Spark."""
    digits = F.regexp_extract(v, f"^\\s*-?0*({'[0-9]' if base == 10 else '[0-9a-fA-F]'}*)", 1)
    fits = F.length(digits) <= 16 if base == 16 else (F.length(digits) < 20) | ((F.length(digits) == 20) & (digits <= "18446744073709551615"))
    return F.when(fits, F.conv(v, base, to))


def _number(v: Column) -> dict[str, Column]:
    x = v.try_cast("decimal(18,6)")
    n = F.when(v.rlike("^-?[0-9]{1,15}$"), v.cast("bigint"))
    return {
        "hex": F.lower(F.hex(n)), "HEX": F.hex(n), "bin": F.bin(n), "oct": conv(v, 10, 8), "b36": F.lower(conv(v, 10, 36)), "abs": F.abs(x).cast("string"), "grouped": F.format_number(x, 2), "whole": F.floor(x).cast("string"),
        "rounded": F.round(x, 0).cast("decimal(18,0)").cast("string"), "sign": F.signum(x.cast("double")).cast("int").cast("string"), "from_hex": conv(v, 16, 10), "char": F.when((n >= 32) & (n < 127), F.char(n)),
        "ordinal": F.when(n.isNotNull(), F.concat(v, F.when((n % 100).between(11, 13), "th").when(n % 10 == 1, "st").when(n % 10 == 2, "nd").when(n % 10 == 3, "rd").otherwise("th"))),
        "percent": F.concat((x * 100).cast("decimal(18,0)").cast("string"), F.lit("%")), "roman": roman(n),
    }


def roman(n: Column) -> Column:
    """Roman numeral of 1 to 3999, place by place."""
    out = []
    for place, (one, five, ten) in ((1000, "M__"), (100, "CDM"), (10, "XLC"), (1, "IVX")):
        digit = (F.floor(n / place) % 10).cast("int")
        forms = ["", one, one * 2, one * 3, one + five, five, five + one, five + one * 2, five + one * 3, one + ten]
        out.append(F.get(F.array(*[F.lit(x) for x in forms]), digit))
    return F.when((n > 0) & (n < 4000), F.concat(*out))


def _url(v: Column) -> dict[str, Column]:
    part = lambda p: F.try_parse_url(v, F.lit(p))
    host, path = part("HOST"), part("PATH")
    return {
        "scheme": part("PROTOCOL"), "host": host, "path": path, "query": part("QUERY"), "fragment": part("REF"), "last": F.when(path.isNotNull(), F.element_at(F.split(path, "/"), -1)),
        "domain": F.regexp_extract(host, "([^.]+\\.[^.]+)$", 1), "bare": F.when(host.isNotNull(), F.regexp_replace(v, "[?#].*$", "")),
    }


def _email(v: Column) -> dict[str, Column]:
    ok = v.rlike("^[^@ ]+@[^@ ]+\\.[^@ ]+$")
    return {"user": F.when(ok, F.split_part(v, F.lit("@"), F.lit(1))), "domain": F.when(ok, F.split_part(v, F.lit("@"), F.lit(2)))}


def _phone(v: Column) -> dict[str, Column]:
    ok = v.rlike("^[+0-9][0-9 ().-]{8,}( ext [0-9]+)?$|^\\([0-9]{3}\\)")
    digits = F.regexp_replace(F.regexp_replace(v, " ext .*$", ""), "[^0-9]", "")
    d = F.when(ok & (F.length(digits) >= 10), F.right(digits, F.lit(10)))
    return {"area": F.substring(d, 1, 3), "mid": F.substring(d, 4, 3), "last": F.substring(d, 7, 4), "digits": d}


def _math(v: Column) -> dict[str, Column]:
    """Functions of numbers; those that are not defined for a number give nothing."""
    x = F.when(v.rlike("^-?[0-9]{1,15}(?:[.][0-9]{1,9})?$"), v.try_cast("double"))
    n = F.when(v.rlike("^[0-9]{1,2}$") & (v.try_cast("int") <= 20), v.try_cast("int"))
    text = lambda c: F.round(c, 6).cast("string")
    return {"factorial": F.factorial(n).cast("string"), "sqrt": text(F.when(x >= 0, F.sqrt(x))), "ln": text(F.when(x > 0, F.log(x))), "square": text(x * x), "reciprocal": text(F.when(x != 0, 1 / x)), "cube": text(x * x * x)}


def _ip(v: Column) -> dict[str, Column]:
    ok = v.rlike("^([0-9]{1,3}\\.){3}[0-9]{1,3}$")
    o = F.split(v, "\\.")
    part = lambda i: F.get(o, F.lit(i))
    value = part(0).cast("bigint") * 16777216 + part(1).cast("bigint") * 65536 + part(2).cast("bigint") * 256 + part(3).cast("bigint")
    return {"reverse": F.when(ok, F.concat_ws(".", F.reverse(o))), "number": F.when(ok, value.cast("string")), "net": F.when(ok, F.concat_ws(".", part(0), part(1), part(2)))}


#: Salutations and suffixes of names that are left out, and particles that belong to the last name.
TITLES, SUFFIXES, PARTICLES = ("Mr.", "Mrs.", "Ms.", "Dr.", "Prof."), ("Jr.", "Sr.", "II", "III", "PhD"), ("van", "de", "von", "del")


def _name(v: Column) -> dict[str, Column]:
    bare = F.trim(F.regexp_replace(F.regexp_replace(v, "^(Mr|Mrs|Ms|Dr|Prof)\\. ", ""), ",? (Jr\\.|Sr\\.|III|II|PhD)$", ""))
    comma = bare.contains(", ")
    first_last = F.when(comma, F.concat(F.regexp_extract(bare, ", (.*)$", 1), F.lit(" "), F.regexp_extract(bare, "^(.*?), ", 1))).otherwise(bare)
    ok = v.rlike("^(?:(?:van|de|von|del) )?[A-Z][A-Za-z.]*[ ,]")
    last = F.regexp_extract(first_last, "((?:\\b(?:van|de|von|del) )?[^ ]+)$", 1)
    first = F.regexp_extract(first_last, "^([^ ]+)", 1)
    return {"first": F.when(ok, first), "last": F.when(ok, last), "initials": F.when(ok, F.concat(F.substring(first, 1, 1), F.substring(last, 1, 1)))}


def _words(v: Column) -> dict[str, Column]:
    w = F.filter(F.split(F.trim(v), " +"), lambda x: x != "")
    return {
        "first": F.get(w, F.lit(0)), "last": F.when(F.size(w) > 0, F.element_at(w, -1)), "count": F.size(w).cast("string"), "chars": F.length(v).cast("string"), "reversed": F.reverse(v), "initials": F.array_join(F.transform(w, lambda x: F.substring(x, 1, 1)), ""),
        "camel": F.concat(F.lower(F.get(w, F.lit(0))), F.array_join(F.transform(F.slice(w, F.lit(2), F.lit(1000)), lambda x: F.initcap(x)), "")), "snake": F.array_join(F.transform(w, lambda x: F.lower(x)), "_"), "unescaped": F.regexp_replace(F.regexp_replace(F.regexp_replace(v, "&lt;", "<"), "&gt;", ">"), "&amp;", "&"),
        "digit_count": F.length(F.regexp_replace(v, "[^0-9]", "")).cast("string"),
    }


def _hashes(v: Column) -> dict[str, Column]:
    return {"md5": F.md5(v.cast("binary")), "sha256": F.sha2(v, 256), "crc32": F.crc32(v.cast("binary")).cast("string"), "base64": F.base64(v.cast("binary")), "hex": F.lower(F.hex(v)), "luhn": F.when(v.rlike("^[0-9]+$"), F.call_function("luhn_check", v).cast("string")), "ascii": F.ascii(v).cast("string")}


def _colour(v: Column) -> dict[str, Column]:
    ok = v.rlike("^#[0-9a-fA-F]{6}$")
    c = lambda i: F.when(ok, F.conv(F.substring(v, i, 2), 16, 10))
    rgb = v.rlike("^rgb\\([0-9]+, [0-9]+, [0-9]+\\)$")
    parts = F.split(F.regexp_replace(v, "[rgb() ]", ""), ",")
    two = lambda i: F.lower(F.lpad(conv(F.get(parts, F.lit(i)), 10, 16), 2, "0"))
    return {"r": c(2), "g": c(4), "b": c(6), "hex": F.when(rgb, F.concat(F.lit("#"), two(0), two(1), two(2)))}


FUNCTIONS = {"date": _date, "number": _number, "math": _math, "url": _url, "email": _email, "phone": _phone, "ip": _ip, "name": _name, "words": _words, "hashes": _hashes, "colour": _colour}


def _entries(keys: Column, values: Column) -> Column:
    """A map of the first value of each key."""
    pairs = F.arrays_zip(keys.alias("key"), values.alias("value"))
    seen = F.filter(pairs, lambda p, i: F.array_position(keys, p["key"]) == i + 1)
    return F.map_from_entries(F.transform(seen, lambda p: F.struct(p["key"].alias("key"), p["value"].alias("value"))))


def open_json(v: Column, depth: int = 3) -> Column:
    """``map<path, value>`` of a JSON object: members of members under ``a.b``, down to ``depth``; null for other text."""
    out = F.map_entries(F.from_json(F.when(v.rlike("^\\s*\\{"), v), "map<string,string>"))
    for _ in range(depth - 1):
        inner = F.transform(
            out,
            lambda e: F.when(
                e["value"].rlike("^\\s*\\{"),
                F.transform(F.map_entries(F.from_json(e["value"], "map<string,string>")), lambda x: F.struct(F.concat(e["key"], F.lit("."), x["key"]).alias("key"), x["value"].alias("value"))),
            ).otherwise(F.array(F.struct(e["key"].alias("key"), e["value"].alias("value")))),
        )
        out = F.flatten(F.filter(inner, lambda x: x.isNotNull()))
    # A name that comes twice counts once, by its first value.
    return F.get(F.transform(F.array(out), lambda x: _entries(x["key"], x["value"])), F.lit(0))


def open_xml(v: Column) -> Column:
    """``map<tag, text>`` of an XML or HTML body: the text of the first element of each tag, and ``tag@name`` for the
    attributes in quotes of the first element with them. Works on bodies that are not well-formed too."""
    body = F.when(v.rlike("<[A-Za-z]"), F.regexp_replace(F.regexp_replace(v, "(?s)<!--.*?-->", ""), "(?is)<(script|style)\\b.*?</\\1>", ""))
    tag = "<([A-Za-z][A-Za-z0-9]*)(?:\\s[^<>]*)?>([^<]*)(?=<)"
    texts = _entries(F.transform(F.regexp_extract_all(body, F.lit(tag), F.lit(1)), lambda x: F.lower(x)), F.transform(F.regexp_extract_all(body, F.lit(tag), F.lit(2)), lambda x: F.trim(x)))
    owner = "<([A-Za-z][A-Za-z0-9]*)\\s+([A-Za-z][A-Za-z0-9-]*)=\"([^\"]*)\""
    names = F.zip_with(F.regexp_extract_all(body, F.lit(owner), F.lit(1)), F.regexp_extract_all(body, F.lit(owner), F.lit(2)), lambda a, b: F.concat(F.lower(a), F.lit("@"), F.lower(b)))
    whole = F.map_from_arrays(F.array(F.lit("text")), F.array(F.trim(F.regexp_replace(body, "<[^>]*>", ""))))
    return F.when(body.isNotNull(), F.map_concat(F.map_filter(texts, lambda k, _: k != "text"), _entries(names, F.regexp_extract_all(body, F.lit(owner), F.lit(3))), whole))


#: Functions whose results have members that only the value tells.
OPEN = {"json": open_json, "xml": open_xml}

#: Shifted points in time, ``date+<n>s`` by seconds and ``date+<n>m`` by months.
SHIFTED = "date+"


def shifted(value: Column, step: str) -> Column:
    """The time that a value tells, moved by a learned parameter."""
    t, n = parse_date(value), int(step[:-1])
    return t + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(n)) if step.endswith("s") else t + F.make_ym_interval(F.lit(0), F.lit(n))


def shift_time(t: datetime, step: str) -> datetime:
    n = int(step[:-1])
    if step.endswith("s"):
        return t + timedelta(seconds=n)
    year, month = divmod(t.year * 12 + t.month - 1 + n, 12)
    return t.replace(year=year, month=month + 1, day=min(t.day, calendar.monthrange(year, month + 1)[1]))


def time_members(t: datetime) -> dict[str, str]:
    """The same members as those of :func:`time_attributes`, for one point in time."""
    last = calendar.monthrange(t.year, t.month)[1]
    days = (t - datetime(1970, 1, 1)).days
    return {
        "year": f"{t.year:04d}", "month": f"{t.month:02d}", "day": f"{t.day:02d}", "month_number": str(t.month), "day_number": str(t.day), "month_name": calendar.month_name[t.month], "month_abbr": calendar.month_abbr[t.month],
        "weekday": calendar.day_name[t.weekday()], "weekday_abbr": calendar.day_abbr[t.weekday()], "iso": f"{t.year:04d}-{t.month:02d}-{t.day:02d}", "time": t.strftime("%H:%M:%S"), "hour": f"{t.hour:02d}", "minute": f"{t.minute:02d}", "stamp": t.strftime("%Y-%m-%d %H:%M:%S"),
        "long": f"{calendar.day_name[t.weekday()]}, {calendar.month_name[t.month]} {t.day:02d}, {t.year:04d}", "quarter": str((t.month + 2) // 3), "day_of_year": str(t.timetuple().tm_yday), "week": str(t.isocalendar()[1]), "month_end": f"{t.year:04d}-{t.month:02d}-{last:02d}", "month_days": str(last),
        "epoch": str(days * 86400 + t.hour * 3600 + t.minute * 60 + t.second), "epoch_days": str(days), "leap": str(calendar.isleap(t.year)).lower(), "first": f"{t.year:04d}-{t.month:02d}-01", "hour12": f"{(t.hour + 11) % 12 + 1:02d}:{t.minute:02d} {'AM' if t.hour < 12 else 'PM'}", "decade": f"{t.year // 10 * 10}s", "short_year": f"{t.year % 100:02d}",
    }

#: Values on which each function is known to do something: its arguments in the index.
EXAMPLES = {
    "date": ["Fri, 03 Apr 2015", "2001-07-09", "8/21/1998", "March 5, 2011", "1999.12.31", "2014-Feb-03", "02 Jun 1987", "2010-01-31 23:59:59", "May 09, 2020, 17:45"],
    "number": ["17", "3.5", "-120.25", "40960", "7", "255"],
    "url": ["http://site3.example.org/en/page-1.html?id=7#top", "https://a.example.com/b/c"],
    "email": ["some.one@mail.example.com", "x1@host.org"],
    "phone": ["(206) 555-0199", "206.555.0199", "+1-2065550199", "206 555 0199", "1-206-5550199", "206.555.0199 ext 4"],
    "json": ['{"k": 12}', '{"name": "x", "at": {"y": 1}}'],
    "xml": ["<html lang=\"en\"><title>A page</title><body>x</body></html>", "<item id=\"3\"><name>x</name></item>"],
    "math": ["5", "0.25", "144"],
    "ip": ["10.2.33.4", "192.168.100.200"],
    "name": ["Dr. Ann B. Carter", "Smith, John", "Mr. Peter van Dyke, Jr.", "Mary Jones"],
    "words": ["small green thing", "two words", "Hello"],
    "hashes": ["any text", "4111111111111111"],
    "colour": ["#a0b1c2", "rgb(10, 20, 30)"],
}


def open_result(name: str, value: Column) -> dict[str, Column]:
    """The attributes of one function's result, under their paths."""
    return {f"{name}.{k}": c for k, c in FUNCTIONS[name](value).items()}


def opened(name: str, value: Column) -> Column:
    """``map<path, value>`` of one function's result: what it is opened into, whether or not its members are known."""
    if name in OPEN:
        members = OPEN[name](value)
        return F.map_from_entries(F.transform(F.filter(F.map_entries(members), lambda e: e["value"].isNotNull()), lambda e: F.struct(F.concat(F.lit(f"{name}."), e["key"]).alias("key"), e["value"].alias("value"))))
    def entries(members: dict[str, Column]) -> Column:
        pairs = F.array(*[F.struct(F.lit(f"{name}.{k}").alias("key"), c.alias("value")) for k, c in members.items()])
        return F.map_from_entries(F.filter(pairs, lambda p: p["value"].isNotNull()))

    if name == "date":  # parsed once for all members
        return F.get(F.transform(F.array(parse_date(value)), lambda t: entries(time_attributes(t))), F.lit(0))
    return entries(FUNCTIONS[name](value))


def environment(value: Column, paths: set[str] | None = None, given: dict[str, Column] | None = None) -> dict[str, Column]:
    """Columns for the paths of a program, or for those of all functions with known members.

    ``given`` has the columns of paths that come from elsewhere: services, functions of code, mappings.
    """
    out = {"$in": value} | (given or {})
    for name in FUNCTIONS:
        if paths is None or any(p.startswith(f"{name}.") for p in paths):
            out |= open_result(name, value)
    if paths is None:
        return out
    for p in paths:
        fn, _, attr = p.partition(".")
        if fn in OPEN:
            out[p] = F.try_element_at(OPEN[fn](value), F.lit(attr))
        elif fn.startswith(SHIFTED):
            out[p] = time_attributes(shifted(value, fn.removeprefix(SHIFTED)))[attr]
        elif fn in conversions():
            out[p] = conversion_column(fn, value)
    return {p: c for p, c in out.items() if p in paths or p == "$in"}
