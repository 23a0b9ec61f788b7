import hashlib
import math
import random
import re

from pyspark.sql import functions as F

from exemplar.llm.secrets import WINDOW, op7_secret_scan, scan, window_entropy

SF = "/root/testdata/sf0.001"
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)


def base(text):
    text = text or ""
    spans = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    spans += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return sorted(spans)


def digest(spans):
    return hashlib.sha256(",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in spans).encode()).hexdigest()


def test_documents(spark):
    docs = {r.doc_id: r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()}
    n = 0
    for r in op7_secret_scan(spark, "/root/testdata/sf0.01").collect():
        want = base(docs[r.doc_id])
        n += len(want)
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == i for _, k, _ in want) for i in range(3))
        assert r.base_sha256 == digest(want)
        assert [s for s in r.spans.split(",") if s and not s.startswith("entropy")] == [f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in want]
    assert n > 5


def test_edges(spark):
    key = "q7RtZ2mX9bLw4KpVn8Yc3Hd"
    texts = [
        None, "", "token=abc", "TOKEN : 'abcdef'", "api_key=\"x1\" apikey=secret=abcdefg", "token=token:abcdefgh", "\U0001f600 secret = abc.def-1 \U0001f600 AKIA" + "A" * 16 + "a",
        "a" * 23, "a" * 24 + "g" + "0" * 30, f"see {key} here", f"token={key}", "see EXAMPLE" + key, "reason" * 5, "aaaa1111" * 6, "x" * 50_000, "/en/some/long-page-of-words/12", "abcdefghijklmnopqrstuvwxyz", "Donaudampfschifffahrtsgesellschaft", "12345678901234567890123", "123e4567-e89b-12d3-a456-426614174000", "AKIAAKIA" + "B" * 14 + "!AKIA0",
    ]
    df = spark.createDataFrame([(i, t, "s") for i, t in enumerate(texts)] * 2, "doc_id long, text string, start string")
    rows = scan(df).collect()
    assert len(rows) == 2 * len(texts)
    for r in rows:
        assert [(s["start"], s["rank"], s["end"]) for s in r.secrets if s["rank"] < 3] == base(texts[r.doc_id])
    extra = {r.doc_id: [(s["start"], s["end"]) for s in r.secrets if s["rank"] == 3] for r in rows}
    # A word in front of a key does not hide it.
    assert {i: s for i, s in extra.items() if s} == {9: [(4, 4 + len(key))], 11: [(4, 11 + len(key))]}
    assert scan(df.limit(0)).count() == 0


def test_window_entropy_is_the_best_window(spark):
    rng = random.Random(9)
    words = ["".join(rng.choice("abcXYZ0189+/") for _ in range(rng.randint(20, 60))) for _ in range(60)]

    def best(w):
        out = 0
        for i in range(len(w) - WINDOW + 1):
            part = w[i : i + WINDOW]
            out = max(out, -sum(part.count(c) / WINDOW * math.log2(part.count(c) / WINDOW) for c in set(part)))
        return out

    for r in spark.createDataFrame([(w,) for w in words], "w string").select("w", window_entropy(F.col("w")).alias("h")).collect():
        assert abs(r.h - best(r.w)) < 1e-9


def test_many_matches_have_their_places(spark):
    text = "".join(f"{'é' * (i % 5)} token={'k' * (6 + i % 9)}{i};" for i in range(1500))
    got = scan(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert [(s["start"], s["rank"], s["end"]) for s in got.secrets] == base(text) and len(base(text)) == 1500


def test_rates_of_random_strings(spark):
    rng = random.Random(11)
    lower, upper, digits = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    kinds = {"lower": (lower + digits, 0.01), "both": (lower + upper + digits, 0.01), "words": (lower, 0.35), "letters": (lower + upper, 0.04)}
    rows = [(k, "".join(rng.choice(a) for _ in range(24))) for k, (a, _) in kinds.items() for _ in range(400)]
    df = spark.createDataFrame([(k, "x " + w) for k, w in rows], "kind string, text string")
    missed = {r.kind: r.missed for r in scan(df).groupBy("kind").agg(F.avg((F.size("secrets") == 0).cast("double")).alias("missed")).collect()}
    assert all(missed[k] <= most for k, (_, most) in kinds.items()), missed
