"""Benchmark tasks rendered from the given tables: an input and an output expression for each."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from exemplar.storage import importable, materialize_all

#: A date in one of eight forms, by the key.
DATE_BY_KEY = (
    "case pmod({k}, 8) when 0 then date_format({d}, 'EEE, dd MMM yyyy') when 1 then date_format({d}, 'yyyy-MMM-dd HH:mm:ss') when 2 then date_format({d}, 'yyyy-MMM-dd') "
    "when 3 then date_format({d}, 'M/d/yyyy') when 4 then date_format({d}, 'yyyy-MM-dd') when 5 then date_format({d}, 'MMMM d, yyyy') when 6 then date_format({d}, 'dd MMM yyyy') else date_format({d}, 'yyyy.MM.dd') end"
)
PHONE_PARTS = ("lpad(cast(200 + c_custkey % 700 as string), 3, '0')", "lpad(cast(100 + c_custkey * 7 % 900 as string), 3, '0')", "lpad(cast(c_custkey * 37 % 10000 as string), 4, '0')")
FIRST = "element_at(array('Ann','John','Mary','Peter','Lucy','Omar','Nina','Karl','Ida','Hugo','Eva','Leo','Rosa','Ivan','Tess','Abel','Vera','Otto','Cleo','Finn'), cast(c_custkey % 20 + 1 as int))"
LAST = "element_at(array('Smith','Jones','van Dyke','Brown','Lopez','Klein','Novak','Moreau','Rossi','Larsen','Costa','Weber','Kovac','Silva','Berg','Hall','Reed'), cast(c_custkey % 17 + 1 as int))"
NAME = (
    f"concat(if(c_custkey % 4 = 0, 'Dr. ', ''), if(c_custkey % 5 = 0, concat({LAST}, ', ', {FIRST}, if(c_custkey % 3 = 0, ' B.', '')), "
    f"concat({FIRST}, if(c_custkey % 3 = 0, ' B.', ''), ' ', {LAST})), if(c_custkey % 7 = 0, ', Jr.', ''))"
)
EMAIL = "concat(lower(substring(md5(cast(c_custkey as string)), 1, 5)), '.', c_custkey, '@mail', c_custkey % 9, '.example.com')"
IP = "concat_ws('.', c_custkey % 223 + 1, c_custkey * 7 % 256, c_custkey * 13 % 256, c_custkey * 3 % 256)"
STREET = "element_at(array('Oak','Elm','Pine','Lake','Hill'), cast(c_custkey % 5 + 1 as int))"
ADDRESS = f"concat(c_custkey % 9999 + 1, ' ', {STREET}, ' St, ', n_name)"
P = ("split_part(p_name, ' ', 1)", "split_part(p_name, ' ', 2)")
PHONE = "concat('(', a, ') ', b, '-', c)"


def _unit(table: str, column: str, items: list[tuple[str, float, float]]) -> list[tuple]:
    text = f"cast(cast({column} as decimal(12,2)) as string)"
    return [("unit", name, table, text, f"cast(round(cast({column} as decimal(12,2)) * cast({a} as decimal(14,8)) + cast({b} as decimal(14,6)), 2) as decimal(20,2))") for name, a, b in items]


#: (category, name, table, input, output); about as many of each category as the benchmark has.
TASKS: list[tuple[str, str, str, str, str]] = [
    *[("demo", n, "part", "p_name", o) for n, o in (("swap", f"concat({P[1]}, ' ', {P[0]})"), ("swap_comma", f"concat({P[1]}, ', ', {P[0]})"), ("first_word", P[0]), ("last_word", P[1]), ("initials", f"concat(left({P[0]}, 1), left({P[1]}, 1))"), ("title", "initcap(p_name)"), ("dash", "replace(p_name, ' ', '-')"), ("first_letter", "left(p_name, 1)"))],
    *[("demo", f"priority_{n}", "orders", "o_orderpriority", o) for n, o in (("number", "left(o_orderpriority, 1)"), ("label", "regexp_extract(o_orderpriority, '-(.*)$', 1)"), ("lower", "lower(regexp_extract(o_orderpriority, '-(.*)$', 1))"), ("proper", "initcap(regexp_extract(o_orderpriority, '-(.*)$', 1))"), ("swapped", "concat(regexp_extract(o_orderpriority, '-(.*)$', 1), ' (', left(o_orderpriority, 1), ')')"), ("letter", "substring(o_orderpriority, 3, 1)"))],
    ("demo", "customer_digits", "customer", "c_name", "regexp_replace(c_name, '[^0-9]', '')"), ("demo", "customer_number", "customer", "c_name", "cast(c_custkey as string)"), ("demo", "customer_prefix", "customer", "c_name", "split_part(c_name, '#', 1)"),
    ("demo", "supplier_digits", "supplier", "s_name", "regexp_replace(s_name, '[^0-9]', '')"), ("demo", "supplier_number", "supplier", "s_name", "cast(s_suppkey as string)"), ("demo", "nation_number", "nation", "n_name", "split_part(n_name, '_', 2)"),
    ("demo", "brand_number", "part", "p_brand", "split_part(p_brand, '#', 2)"), ("demo", "brand_blank", "part", "p_brand", "replace(p_brand, '#', ' ')"),
    *[("demo", f"email_{n}", "customer", EMAIL, o) for n, o in (("user", f"split_part({EMAIL}, '@', 1)"), ("domain", f"split_part({EMAIL}, '@', 2)"), ("top", "'com'"), ("host", f"split_part(split_part({EMAIL}, '@', 2), '.', 1)"), ("at", f"replace({EMAIL}, '@', ' at ')"))],
    *[("demo", f"phone_{n}", "phones", PHONE, o) for n, o in (("digits", "concat(a, b, c)"), ("dots", "concat_ws('.', a, b, c)"), ("dashes", "concat_ws('-', a, b, c)"), ("area", "a"), ("last", "c"))],
    *[("demo", f"segment_{n}", "customer", "c_mktsegment", o) for n, o in (("proper", "initcap(c_mktsegment)"), ("lower", "lower(c_mktsegment)"), ("three", "left(c_mktsegment, 3)"), ("letter", "left(c_mktsegment, 1)"), ("reverse", "reverse(c_mktsegment)"))],
    *[("demo", f"url_{n}", "pages", "url", o) for n, o in (("last", "element_at(split(parse_url(url, 'PATH'), '/'), -1)"), ("host", "parse_url(url, 'HOST')"), ("scheme", "parse_url(url, 'PROTOCOL')"), ("path", "parse_url(url, 'PATH')"), ("upper_host", "upper(parse_url(url, 'HOST'))"))],
    *[("demo", f"turn_{n}", "conversations", "concat(conv_id, ' ', role, ' ', turn)", o) for n, o in (("role_turn", "concat(role, ':', turn)"), ("conv_turn", "concat(conv_id, '-', turn)"), ("initial", "concat(upper(left(role, 1)), turn)"), ("padded", "lpad(cast(turn as string), 3, '0')"))],
    *[("head", f"date_{n}", "orders", DATE_BY_KEY.format(k="o_orderkey", d="o_orderdate"), f"date_format(o_orderdate, '{o}')") for n, o in (("iso", "yyyy-MM-dd"), ("iso_weekday", "yyyy-MM-dd-EEEE"), ("iso_paren", "yyyy-MM-dd (EEE)"), ("month_abbr", "MMM"), ("weekday", "EEEE"), ("weekday3", "EEE"), ("year", "yyyy"), ("us", "MM/dd/yyyy"), ("month_year", "MMMM yyyy"))],
    ("head", "date_quarter", "orders", DATE_BY_KEY.format(k="o_orderkey", d="o_orderdate"), "concat('Q', quarter(o_orderdate))"),
    *[("head", f"name_{n}", "customer", NAME, o) for n, o in (("last_first", f"concat({LAST}, ', ', {FIRST})"), ("first", FIRST), ("last", LAST), ("initials", f"concat(left({FIRST}, 1), left({LAST}, 1))"), ("short", f"concat(left({FIRST}, 1), '. ', {LAST})"), ("plain", f"concat({FIRST}, ' ', {LAST})"), ("suffix", "if(c_custkey % 7 = 0, 'Jr.', '')"))],
    *[("head", f"address_{n}", "customer_nation", ADDRESS, o) for n, o in (("nation", "n_name"), ("region", "r_name"), ("full", f"concat({ADDRESS}, ', ', r_name)"), ("house", "cast(c_custkey % 9999 + 1 as string)"), ("street", f"concat({STREET}, ' St')"), ("nation_number", "cast(n_nationkey as string)"))],
    *[("head", f"phone_{n}", "phones", "case pmod(k, 6) when 0 then concat('(', a, ') ', b, '-', c) when 1 then concat_ws('.', a, b, c) when 2 then concat('+1-', a, b, c) when 3 then concat_ws(' ', a, b, c) when 4 then concat('1-', a, '-', b, c) else concat(concat_ws('.', a, b, c), ' ext ', pmod(k, 90)) end", o) for n, o in (("area", "a"), ("e164", "concat('+1', a, b, c)"), ("paren", "concat('(', a, ') ', b, '-', c)"), ("dots", "concat_ws('.', a, b, c)"), ("last", "c"), ("extension", "if(pmod(k, 6) = 5, cast(pmod(k, 90) as string), '')"))],
    *[("head", f"ip_{n}", "customer", IP, o) for n, o in (("first", "cast(c_custkey % 223 + 1 as string)"), ("net", "concat(concat_ws('.', c_custkey % 223 + 1, c_custkey * 7 % 256, c_custkey * 13 % 256), '.0/24')"), ("reverse", "concat_ws('.', c_custkey * 3 % 256, c_custkey * 13 % 256, c_custkey * 7 % 256, c_custkey % 223 + 1)"), ("number", "cast((c_custkey % 223 + 1) * 16777216 + (c_custkey * 7 % 256) * 65536 + (c_custkey * 13 % 256) * 256 + c_custkey * 3 % 256 as string)"), ("last", "cast(c_custkey * 3 % 256 as string)"), ("private", "if(c_custkey % 223 + 1 = 10, 'yes', 'no')"))],
    *[("head", f"url_{n}", "pages", "url", o) for n, o in (("domain", "regexp_extract(parse_url(url, 'HOST'), '([^.]+[.][^.]+)$', 1)"), ("no_scheme", "regexp_replace(url, '^[a-z]+://', '')"), ("host_path", "concat(parse_url(url, 'HOST'), parse_url(url, 'PATH'))"), ("bare", "regexp_replace(url, '[?#].*$', '')"), ("top", "element_at(split(parse_url(url, 'HOST'), '[.]'), -1)"))],
    *[("head", f"email_{n}", "customer", EMAIL, o) for n, o in (("upper", f"upper({EMAIL})"), ("site", "'example.com'"), ("masked", f"concat(left({EMAIL}, 1), '***@', split_part({EMAIL}, '@', 2))"), ("user_upper", f"upper(split_part({EMAIL}, '@', 1))"))],
    *[("qa", f"json_{n}", "events", "props", o) for n, o in (("k", "get_json_object(props, '$.k')"), ("key", "'k'"), ("next", "cast(cast(get_json_object(props, '$.k') as int) + 1 as string)"), ("padded", "lpad(get_json_object(props, '$.k'), 4, '0')"))],
    *[("qa", f"text_{n}", "part", i, o) for n, i, o in (("collapse", "replace(p_name, ' ', '   ')", "p_name"), ("trim", "concat('  ', p_name, ' ')", "p_name"), ("reverse", "p_name", "reverse(p_name)"), ("left_pad", "p_brand", "lpad(p_brand, 10, ' ')"), ("camel", "p_name", f"concat(lower({P[0]}), initcap({P[1]}))"), ("snake", "p_name", "replace(lower(p_name), ' ', '_')"), ("unsnake", "replace(p_name, ' ', '_')", "p_name"), ("title", "upper(p_name)", "initcap(p_name)"), ("upper", "p_name", "upper(p_name)"), ("lower", "p_type", "lower(p_type)"), ("vowels", "p_name", "regexp_replace(p_name, '[AEIOUaeiou]', '')"), ("punct", "concat(p_name, '!?')", "p_name"), ("first3", "p_type", "left(p_type, 3)"), ("unescape", f"concat({P[0]}, ' &amp; ', {P[1]})", f"concat({P[0]}, ' & ', {P[1]})"))],
    *[("qa", f"number_{n}", "orders", i, o) for n, i, o in (("round2", "cast(cast(o_totalprice as decimal(14,4)) as string)", "cast(round(cast(o_totalprice as decimal(14,4)), 2) as decimal(14,2))"), ("round0", "cast(cast(o_totalprice as decimal(14,2)) as string)", "cast(round(cast(o_totalprice as decimal(14,2)), 0) as decimal(14,0))"), ("grouped", "cast(cast(o_totalprice as decimal(14,2)) as string)", "format_number(cast(o_totalprice as decimal(14,2)), 2)"), ("ordinal", "cast(o_custkey as string)", "concat(o_custkey, case when o_custkey % 100 between 11 and 13 then 'th' when o_custkey % 10 = 1 then 'st' when o_custkey % 10 = 2 then 'nd' when o_custkey % 10 = 3 then 'rd' else 'th' end)"), ("whole", "cast(cast(o_totalprice as decimal(14,2)) as string)", "cast(floor(cast(o_totalprice as decimal(14,2))) as string)"), ("padded", "cast(o_custkey as string)", "lpad(cast(o_custkey as string), 8, '0')"), ("currency", "cast(o_custkey as string)", "concat('$', o_custkey)"), ("percent", "cast(cast(o_custkey % 100 / 100 as decimal(4,2)) as string)", "concat(o_custkey % 100, '%')"), ("sign", "cast(o_custkey - 700 as string)", "cast(sign(o_custkey - 700) as int)"), ("scientific", "cast(o_orderkey as string)", "concat(left(o_orderkey, 1), 'e', length(o_orderkey) - 1)"))],
    *[("qa", f"date_{n}", "orders", "date_format(o_orderdate, 'yyyy-MM-dd')", o) for n, o in (("epoch", "cast(unix_date(cast(o_orderdate as date)) * 86400L as string)"), ("quarter", "cast(quarter(o_orderdate) as string)"), ("week", "cast(weekofyear(o_orderdate) as string)"), ("month_end", "cast(last_day(o_orderdate) as string)"), ("day_of_year", "cast(dayofyear(o_orderdate) as string)"), ("month_days", "cast(day(last_day(o_orderdate)) as string)"), ("leap", "cast(day(last_day(make_date(year(o_orderdate), 2, 1))) = 29 as string)"), ("first", "date_format(o_orderdate, 'yyyy-MM-01')"))],
    *[("qa", f"count_{n}", "part", "p_name", o) for n, o in (("chars", "cast(length(p_name) as string)"), ("words", "cast(size(split(p_name, ' ')) as string)"), ("vowels", "cast(length(regexp_replace(p_name, '[^aeiouAEIOU]', '')) as string)"), ("first_length", f"cast(length({P[0]}) as string)"))],
    *[("qa", f"page_{n}", "pages", "html", o) for n, o in (("title", "trim(regexp_extract(html, '(?is)<title[^>]*>(.*?)</title>', 1))"), ("lang", "regexp_extract(html, '(?is)<html[^>]*lang=\"?([a-z]+)', 1)"), ("heading", "trim(regexp_extract(html, '(?is)<h1[^>]*>(.*?)</h1>', 1))"), ("link", "regexp_extract(html, 'href=\"([^\"]+)', 1)"), ("charset", "regexp_extract(html, 'charset=\"?([A-Za-z0-9-]+)', 1)"), ("has_script", "if(html like '%<script%', 'yes', 'no')"), ("start", "left(html, 9)"), ("title_upper", "upper(trim(regexp_extract(html, '(?is)<title[^>]*>(.*?)</title>', 1)))"), ("length", "cast(length(html) as string)"))],
    *_unit("lineitem", "l_quantity", [("inch_cm", 2.54, 0), ("cm_inch", 0.393700787, 0), ("foot_metre", 0.3048, 0), ("metre_foot", 3.280839895, 0), ("mile_km", 1.609344, 0), ("km_mile", 0.621371192, 0), ("yard_metre", 0.9144, 0), ("inch_mm", 25.4, 0), ("nautical_km", 1.852, 0), ("fathom_metre", 1.8288, 0), ("pound_kg", 0.45359237, 0), ("kg_pound", 2.204622622, 0), ("ounce_gram", 28.349523, 0), ("gram_ounce", 0.035273962, 0), ("stone_kg", 6.35029318, 0), ("ton_pound", 2204.62262, 0), ("gram_carat", 5, 0), ("kg_stone", 0.157473044, 0), ("grain_mg", 64.79891, 0), ("ton_kg", 1000, 0)]),
    *_unit("part", "p_size", [("f_c", 0.55555556, -17.777778), ("c_f", 1.8, 32), ("c_k", 1, 273.15), ("k_c", 1, -273.15), ("f_k", 0.55555556, 255.372222), ("k_f", 1.8, -459.67), ("gallon_litre", 3.785411784, 0), ("litre_gallon", 0.264172052, 0), ("quart_litre", 0.946352946, 0), ("cup_ml", 236.588, 0), ("floz_ml", 29.5735, 0), ("pint_litre", 0.473176, 0), ("tbsp_ml", 14.7868, 0), ("barrel_litre", 158.987, 0)]),
    *_unit("customer", "c_acctbal", [("acre_ha", 0.40468564, 0), ("ha_acre", 2.47105381, 0), ("sqft_sqm", 0.09290304, 0), ("sqm_sqft", 10.7639104, 0), ("sqmi_sqkm", 2.58998811, 0), ("sqin_sqcm", 6.4516, 0), ("mph_kmh", 1.609344, 0), ("kmh_mph", 0.621371192, 0), ("knot_kmh", 1.852, 0), ("ms_kmh", 3.6, 0), ("hour_minute", 60, 0), ("minute_second", 60, 0), ("day_hour", 24, 0), ("second_hour", 0.00027778, 0), ("kb_mb", 0.00097656, 0), ("gib_mb", 1073.741824, 0)]),
    *[("other", f"shift_{n}", "events", "date_format(ts, 'yyyy-MM-dd HH:mm:ss')", f"date_format(ts + interval '{m}' minute, '{f}')") for n, m, f in (("plus3", 180, "yyyy-MM-dd HH:mm:ss"), ("minus3", -180, "yyyy-MM-dd HH:mm:ss"), ("india", 330, "yyyy-MM-dd HH:mm:ss"), ("pacific", -480, "yyyy-MM-dd HH:mm:ss"), ("japan", 540, "yyyy-MM-dd HH:mm:ss"), ("plus1", 60, "yyyy-MM-dd HH:mm:ss"), ("date_only", 0, "yyyy-MM-dd"))],
    ("other", "shift_long", "events", "date_format(ts, 'MMMM dd, yyyy, HH:mm')", "date_format(ts + interval '180' minute, 'MMMM dd, yyyy, HH:mm')"),
    *[("other", f"colour_{n}", "part", i, o) for n, i, o in (("rgb_hex", "concat('rgb(', p_partkey % 256, ', ', p_partkey * 7 % 256, ', ', p_partkey * 13 % 256, ')')", "lower(concat('#', lpad(hex(p_partkey % 256), 2, '0'), lpad(hex(p_partkey * 7 % 256), 2, '0'), lpad(hex(p_partkey * 13 % 256), 2, '0')))"), ("hex_rgb", "lower(concat('#', lpad(hex(p_partkey % 256), 2, '0'), lpad(hex(p_partkey * 7 % 256), 2, '0'), lpad(hex(p_partkey * 13 % 256), 2, '0')))", "concat('rgb(', p_partkey % 256, ', ', p_partkey * 7 % 256, ', ', p_partkey * 13 % 256, ')')"), ("red", "lower(concat('#', lpad(hex(p_partkey % 256), 2, '0'), '0a0b'))", "cast(p_partkey % 256 as string)"), ("green", "lower(concat('#0a', lpad(hex(p_partkey % 256), 2, '0'), '0b'))", "cast(p_partkey % 256 as string)"), ("blue", "lower(concat('#0a0b', lpad(hex(p_partkey % 256), 2, '0')))", "cast(p_partkey % 256 as string)"), ("grey", "lower(concat('#', repeat(lpad(hex(p_partkey % 256), 2, '0'), 3)))", "concat(round(p_partkey % 256 / 2.56, 0), '%')"))],
    *[("other", f"base_{n}", "orders", i, o) for n, i, o in (("hex", "cast(o_orderkey * 97 as string)", "lower(hex(o_orderkey * 97))"), ("unhex", "lower(hex(o_orderkey * 97))", "cast(o_orderkey * 97 as string)"), ("bin", "cast(o_custkey as string)", "bin(o_custkey)"), ("unbin", "bin(o_custkey)", "cast(o_custkey as string)"), ("oct", "cast(o_custkey as string)", "conv(o_custkey, 10, 8)"), ("unoct", "conv(o_custkey, 10, 8)", "cast(o_custkey as string)"), ("b36", "cast(o_orderkey * 97 as string)", "lower(conv(o_orderkey * 97, 10, 36))"), ("hex_bin", "lower(hex(o_custkey))", "bin(o_custkey)"))],
    ("other", "roman", "part", "cast(p_size as string)", "concat(element_at(array('','X','XX','XXX','XL','L'), cast(floor(p_size / 10) as int) + 1), element_at(array('','I','II','III','IV','V','VI','VII','VIII','IX'), p_size % 10 + 1))"),
    ("other", "roman_lower", "part", "cast(p_size as string)", "lower(concat(element_at(array('','X','XX','XXX','XL','L'), cast(floor(p_size / 10) as int) + 1), element_at(array('','I','II','III','IV','V','VI','VII','VIII','IX'), p_size % 10 + 1)))"),
    ("other", "unroman", "part", "concat(element_at(array('','X','XX','XXX','XL','L'), cast(floor(p_size / 10) as int) + 1), element_at(array('','I','II','III','IV','V','VI','VII','VIII','IX'), p_size % 10 + 1))", "cast(p_size as string)"),
    ("other", "roman_chapter", "part", "cast(p_size as string)", "concat('Ch. ', element_at(array('','X','XX','XXX','XL','L'), cast(floor(p_size / 10) as int) + 1), element_at(array('','I','II','III','IV','V','VI','VII','VIII','IX'), p_size % 10 + 1))"),
    *[("other", f"degree_{n}", "customer", "cast(cast(c_acctbal / 100 as decimal(8,4)) as string)", o) for n, o in (("dms", "concat(floor(abs(c_acctbal / 100)), 'd ', floor(abs(c_acctbal / 100) % 1 * 60), 'm')"), ("radians", "cast(round(cast(c_acctbal / 100 as decimal(8,4)) * 0.01745329, 2) as decimal(10,2))"), ("letter", "if(c_acctbal < 0, 'S', 'N')"), ("rounded", "cast(round(cast(c_acctbal / 100 as decimal(8,4)), 0) as decimal(8,0))"), ("minutes", "cast(round(cast(c_acctbal / 100 as decimal(8,4)) * 60, 1) as decimal(12,1))"), ("turns", "cast(round(cast(c_acctbal / 100 as decimal(8,4)) * 0.00277778, 4) as decimal(12,4))"))],
    *[("other", f"code_{n}", "part", i, o) for n, i, o in (("of_char", "left(p_name, 1)", "cast(ascii(p_name) as string)"), ("to_char", "cast(65 + p_size % 26 as string)", "chr(65 + p_size % 26)"), ("hex", "p_brand", "lower(hex(p_brand))"), ("rot13", "p_name", "translate(p_name, 'abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ', 'nopqrstuvwxyzabcdefghijklmNOPQRSTUVWXYZABCDEFGHIJKLM')"))],
    *[("other", f"calendar_{n}", "orders", "date_format(o_orderdate, 'yyyy-MM-dd')", o) for n, o in (("unix", "cast(unix_date(cast(o_orderdate as date)) * 86400L as string)"), ("days", "cast(unix_date(cast(o_orderdate as date)) as string)"), ("serial", "cast(unix_date(cast(o_orderdate as date)) + 25569 as string)"), ("julian", "cast(unix_date(cast(o_orderdate as date)) + 2440588 as string)"), ("ordinal", "concat(year(o_orderdate), '-', lpad(dayofyear(o_orderdate), 3, '0'))"), ("decade", "concat(floor(year(o_orderdate) / 10) * 10, 's')"))],
    *[("other", f"check_{n}", "part", "cast(p_partkey * 7919 + 1000000 as string)", o) for n, o in (("md5", "md5(cast(p_partkey * 7919 + 1000000 as string))"), ("sha8", "left(sha2(cast(p_partkey * 7919 + 1000000 as string), 256), 8)"), ("crc32", "cast(crc32(cast(p_partkey * 7919 + 1000000 as string)) as string)"), ("luhn", "cast(luhn_check(cast(p_partkey * 7919 + 1000000 as string)) as string)"))],
    ("other", "nation_region", "customer_nation", "n_name", "r_name"), ("other", "nation_region_lower", "customer_nation", "n_name", "lower(r_name)"), ("other", "code_region_lower", "customer_nation", "concat('N', lpad(cast(n_nationkey as string), 3, '0'), '/', n_name)", "lower(r_name)"), ("other", "segment_code", "customer", "c_mktsegment", "concat(left(c_mktsegment, 1), right(c_mktsegment, 1))"),
]
CATEGORIES = ("demo", "head", "qa", "unit", "other")


def _source(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, str]:
    """The rows of a family and the key that orders them."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    if name == "customer_nation":
        return read("customer").join(read("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read("region"), F.col("n_regionkey") == F.col("r_regionkey")), "c_custkey"
    if name == "phones":
        return read("customer").select(F.col("c_custkey").alias("k"), *[F.expr(e).alias(x) for e, x in zip(PHONE_PARTS, "abc")]), "k"
    key = {"part": "p_partkey", "orders": "o_orderkey", "customer": "c_custkey", "supplier": "s_suppkey", "nation": "n_nationkey", "pages": "page_id", "conversations": "conv_id * 1000 + turn", "events": "event_id", "lineitem": "l_orderkey * 10 + l_linenumber"}[name]
    return read(name), key


def first_rows(df: DataFrame, key: str, inputs: list[str], n: int) -> DataFrame:
    """``(which, nth, _key, input)``: for each input expression ``n`` rows, as many different shapes as it has first.

    One aggregation over all rows keeps the smallest keys of each shape, a few by a hash of the value, so what is ranked
    then are shapes and not rows.
    """
    cells = F.array(*[F.struct(F.lit(i).alias("which"), F.expr(e).cast("string").alias("input")) for i, e in enumerate(inputs)])
    rows = df.select(F.expr(key).cast("long").alias("_key"), F.explode(cells).alias("c")).select("_key", "c.*").where("input is not null")
    shape = F.xxhash64(F.regexp_replace(F.regexp_replace("input", "[A-Za-z]+", "a"), "[0-9]+", "0"))
    few = rows.groupBy("which", shape.alias("shape"), F.pmod(F.xxhash64("input"), F.lit(64)).alias("part")).agg(F.min(F.struct("_key", "input")).alias("r")).select("which", "shape", "r.*")
    nth = F.row_number().over(Window.partitionBy("which", "shape").orderBy("_key"))
    distinct = few.withColumn("nth", nth).where(F.col("nth") <= n)
    idx = F.row_number().over(Window.partitionBy("which").orderBy("nth", "_key"))
    return distinct.withColumn("idx", idx).where(F.col("idx") <= n).select("which", F.col("idx").alias("nth"), "_key", "input")


def task_name(category: str, name: str) -> str:
    return f"{category}_{name}"


def task_examples(spark: SparkSession, sf_dir: str, train: int = 3, test: int = 3, only: str | None = None) -> DataFrame:
    """``(task_id, category, row_idx, input, output, split)``: for each task a few rows with distinct inputs.

    Train rows show distinct shapes where the column has several, as a user would choose them. Rows are chosen from the
    whole tables by their inputs; outputs are then worked out for the chosen rows only.
    """
    importable(spark)
    by_table: dict[str, list] = {}
    for t in TASKS:
        if only is None or t[0] == only:
            by_table.setdefault(t[2], []).append(t)

    def made(name: str, own: list) -> DataFrame:
        df, key = _source(spark, sf_dir, name)
        inputs = list(dict.fromkeys(i for _, _, _, i, _ in own))
        # A task whose output is null for some rows takes those that follow.
        chosen = first_rows(df, key, inputs, 4 * (train + test))
        keyed = df.withColumn("_key", F.expr(key).cast("long"))
        rows = keyed.join(F.broadcast(chosen.groupBy("_key").agg(F.collect_list(F.struct("which", "nth")).alias("chosen"))), "_key")
        outputs = lambda i: F.array(*[F.struct(F.lit(task_name(c, n)).alias("task_id"), F.lit(c).alias("category"), F.expr(o).cast("string").alias("output")) for c, n, _, x, o in own if x == i])
        cells = F.array(*[F.struct(F.lit(k).alias("which"), F.expr(i).cast("string").alias("input"), outputs(i).alias("outputs")) for k, i in enumerate(inputs)])
        at = rows.select("_key", "chosen", F.explode(cells).alias("c")).select("_key", "c.*", F.explode("chosen").alias("at")).where("at.which = which")
        return at.select(F.col("at.nth").alias("nth"), "_key", "input", F.explode("outputs").alias("o")).select("o.task_id", "o.category", "nth", "_key", "input", "o.output")

    # Of one table at a time: one plan of all tasks is more than a driver with a small heap can hold.
    every = materialize_all((made(name, own) for name, own in by_table.items()), "pairs", 1)
    every = every.where("output is not null").groupBy("task_id", "category", "input", "output").agg(F.min(F.struct("nth", "_key")).alias("at"))
    # Rows with different outputs first: a user would not give the same one three times.
    every = every.withColumn("same", F.row_number().over(Window.partitionBy("task_id", "output").orderBy("at")))
    idx = F.row_number().over(Window.partitionBy("task_id").orderBy("same", "at")) - 1
    out = every.withColumn("row_idx", idx).where(F.col("row_idx") < train + test)
    return out.select("task_id", "category", F.col("row_idx").cast("int").alias("row_idx"), "input", "output", F.when(F.col("row_idx") < train, "train").otherwise("test").alias("split"))
