import hashlib
import hmac
import re
from collections import defaultdict

import pytest
import regex
from pyspark.sql import functions as F

from exemplar.llm import pii
from exemplar.llm.pii import keyed_hash, op10_pii, pseudonymise, replace_entities, surrogate_table

SF = "/root/testdata/sf0.01"
KEY = "a key for tests"


def luhn(d):
    return sum((int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4)) for i, c in enumerate(reversed(d))) % 10 == 0


def mod97(account):
    bare = account.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in bare[4:] + bare[:4])) % 97


def brute(text):
    """Entities of a text, by a second implementation: the fixed patterns, then all words of introduced names."""
    any_ = regex.compile(pii.ANY)
    title = regex.compile(f"^(?:{pii.TITLE} )+")
    first = any_.findall(text)
    names = [x for x in first if "@" not in x and not re.search("[0-9]", x)]
    words = {w for x in names for w in title.sub("", x).split(" ") if regex.match(r"\p{Lu}", w) and not w.endswith(".")}
    if not words:
        return first
    run = "|".join(sorted(words, key=lambda w: (-len(w), w)))
    return regex.findall(pii.ANY + rf"|(?<!\p{{L}})(?:{run})(?: (?:{run}))*+(?!\p{{L}})", text)


def canon(kind, x):
    digits = re.sub(r"\D", "", x)
    if kind == "name":
        return regex.sub(f"^(?:{pii.TITLE} )+", "", x)
    return {"email": x.lower(), "ip": ".".join(str(int(o)) for o in x.split(".")) if kind == "ip" else "", "iban": x.replace(" ", ""), "phone": digits[-10:]}.get(kind, digits)


def test_documents_against_brute_force(spark):
    before = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}
    rows = pseudonymise(spark.read.parquet(f"{SF}/documents.parquet"), KEY).collect()
    assert len(rows) == len(before)
    forth, back, seen = {}, {}, set()
    for r in rows:
        text = before[r.doc_id]
        want = brute(text or "")
        assert [e.found for e in r.entities] == want
        rest = text
        for e in r.entities:
            at = rest.index(e.found)
            rest = rest[at + len(e.found) :]
            a, b = (e.type, canon(e.type, e.found)), (e.type, canon(e.type, e.surrogate))
            assert forth.setdefault(a, b) == b and back.setdefault(b, a) == a
            seen.add(a)
        built, rest = "", text
        for e in r.entities:
            gap, rest = rest.split(e.found, 1)
            built += gap + e.surrogate
        assert r.text == (built + rest if text is not None else None)
    assert seen and not seen & set(back)
    got = op10_pii(spark, SF)
    assert got.columns == ["doc_id", "text", "n_entities", "types"] and {r.doc_id: r.n_entities for r in got.collect()} == {r.doc_id: len(r.entities) for r in rows}


def one(spark, texts, key=KEY):
    df = spark.createDataFrame([(i, t, "s", 1) for i, t in enumerate(texts)], "doc_id int, text string, entities string, _n int")
    return [(r.text, [tuple(e) for e in r.entities]) for r in pseudonymise(df, key).orderBy("doc_id").collect()]


def test_formats_types_and_coreference(spark):
    texts = [
        "Mail Bob.Lee7@Mail3.example.com or bob.lee7@mail3.example.com now.",
        "Call (212) 555-0137 or 212-555-0137; not 2125550137. IP 10.20.30.40.",
        "Card 4111111111111111 and 4111 1111 1111 1111, other 4111111111111112",
        "Mr. Smith met Frau Müller Weiß. госпожа Иванова, κύριος Παππάς", None, "", "nothing at all (555) 12",
        "078-05-1120 DE89 3704 0044 0532 0130 00", "Mr. Smith again", "+1 212-555-0137 and +44 212 555 0137",
    ]
    got = one(spark, texts)
    e = [dict() if not x[1] else {f: s for _, f, s in x[1]} for x in got]
    assert got[4] == (None, []) and got[5] == ("", []) and got[6] == (texts[6], [])
    a, b = e[0]["Bob.Lee7@Mail3.example.com"], e[0]["bob.lee7@mail3.example.com"]
    assert a.lower() == b and a != b and re.fullmatch(r"[A-Z][a-z]{2}\.[A-Z][a-z]{2}\d@[A-Z][a-z]{3}\d\.[a-z]{7}\.com", a)
    p = e[1]
    bare = lambda x: re.sub(r"\D", "", x)
    assert re.fullmatch(r"\(\d{3}\) \d{3}-\d{4}", p["(212) 555-0137"]) and bare(p["(212) 555-0137"]) == bare(p["212-555-0137"])
    assert bare(e[9]["+1 212-555-0137"]) == "1" + bare(p["212-555-0137"]) and e[9]["+44 212 555 0137"].startswith("+44 ")
    assert all(0 < int(x) < 255 for x in p["10.20.30.40"].split("."))
    c = e[2]
    assert luhn(c["4111111111111111"]) and c["4111 1111 1111 1111"].replace(" ", "") == c["4111111111111111"] and c["4111111111111112"] != c["4111111111111111"]
    n = e[3]
    assert n["Mr. Smith"] == e[8]["Mr. Smith"] and n["Mr. Smith"].endswith("ron")
    assert len(n["Frau Müller Weiß"].split()) == 3 and re.fullmatch("госпожа [а-яА-Я]+на", n["госпожа Иванова"]) and re.fullmatch("κύριος [α-ωΑ-Ως]+ρος", n["κύριος Παππάς"])
    account = e[7]["DE89 3704 0044 0532 0130 00"]
    assert re.fullmatch(r"\d{3}-\d{2}-\d{4}", e[7]["078-05-1120"]) and re.fullmatch(r"DE\d\d( \d{4}){4} \d\d", account) and mod97(account) == 1
    assert one(spark, texts, key="other")[0] != got[0] and one(spark, texts) == got
    assert one(spark, texts[:1] * 3) == [got[0]] * 3
    assert pseudonymise(spark.createDataFrame([], "text string, doc_id long"), KEY).count() == 0


def test_one_person_stays_one_person(spark):
    texts = [
        "Mr. John Smith met us. Smith said John Smith would call. Mr. Smith agreed.",
        "Dr. Anna Brown, Prof. Kurt Weber, signed by John Smith",
        "Smith's hat, a Smithy and O'Neil. Mrs. Mary O'Neil-Lee left Mary; mary stays. Herr Jan van Dyke, Dyke.",
    ]
    (a, _), (b, _), (c, _) = one(spark, texts)
    m = re.fullmatch(r"Mr\. (\w+) (\w+) met us\. (\w+) said (\w+) (\w+) would call\. Mr\. (\w+) agreed\.", a)
    first, last = m[1], m[2]
    assert m.groups() == (first, last, last, first, last, last) and {first, last} & {"John", "Smith"} == set() and first.endswith("ron")
    m = re.fullmatch(r"Dr\. (\w+) (\w+), Prof\. (\w+) (\w+), signed by (\w+) (\w+)", b)
    assert (m[5], m[6]) == (first, last) and len(set(m.groups())) == 6 and not set(m.groups()) & {"Anna", "Brown", "Kurt", "Weber"}
    m = re.fullmatch(r"Smith's hat, a Smithy and O'Neil\. Mrs\. (\w+) ([\w'-]+) left (\w+); mary stays\. Herr (\w+) van (\w+), (\w+)\.", c)
    assert m[1] == m[3] and m[1].endswith("ra") and m[5] == m[6] and "Dyke" not in c and "Lee" not in c


def test_gate_lets_every_entity_pass(spark):
    texts = ["1.2.3.4", "078-05-1120", "GB82WEST12345698765432", "AB12ABCDEFGH", "(212) 555-0137", "4111 1111 1111 1111", "Miss Ann", "Κυρία Παππά", "Name: Ann Lee", "Господин Иванов", "M. x@y.zz"]
    texts += [f"{t} Xy Zw" for t in pii.FEMALE + pii.MALE + pii.EITHER + pii.CUES]
    rows = spark.createDataFrame([(t,) for t in texts], "t string").select("t", pii.passes(F.col("t")).alias("gate"), F.col("t").rlike(pii.ANY).alias("any")).collect()
    assert all(r.gate and r.any for r in rows)


def test_keyed_hash_is_the_standard_one(spark):
    for key in ("k", "long " * 30):
        got = spark.createDataFrame([("a",), ("é",), ("",)], "m string").select("m", keyed_hash(key, F.col("m")).alias("h")).collect()
        assert all(r.h == hmac.new(key.encode(), r.m.encode(), hashlib.sha256).hexdigest() for r in got)


def test_collisions_are_drawn_again(spark):
    entities = spark.createDataFrame([("phone", f"{i:02d}", None, 1) for i in range(40)] + [("name", f"N{i}", "m", 1) for i in range(500)], "type string, canon string, gender string, n int")
    rows = surrogate_table(entities, KEY, 400).collect()
    by = defaultdict(list)
    for r in rows:
        by[r.type].append(r.surrogate)
        assert r.type != "phone" or int(r.surrogate) >= 40
    assert len(set(by["phone"])) == 40 and len(set(by["name"])) == 500


def test_hot_entities_long_texts_and_keys(spark):
    rows = [(i % 3, f"write to all@example.com about {i}") for i in range(300)] + [(9, "word " * 200_000 + "10.1.2.3"), (None, "a@b.cc")]
    df = spark.createDataFrame([(*r, "x", len(r[1])) for r in rows], "doc_id long, text string, key string, n_chars long")
    out = replace_entities(spark, df, "")
    assert out.columns == df.columns
    got = out.collect()
    assert len(got) == len(rows) and len({re.search(r"\S+@\S+", r.text)[0] for r in got if "about" in r.text}) == 1
    assert all(r.n_chars == len(r.text) for r in got) and "10.1.2.3" not in "".join(r.text for r in got)
    with pytest.raises(TypeError):
        pseudonymise(df)
