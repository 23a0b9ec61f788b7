import hashlib
import random

import numpy as np

from exemplar.llm.suffix_dedup import multikey_sort, op2_suffix_dedup, remove_repeats

SF = "/root/testdata/sf0.001"


def brute(rows, width):
    """Spans and rest of each text, from a dictionary of all windows in order."""
    seen, out = {}, {}
    for i, t in sorted({i: t for i, t in rows}.items()):
        b = (t or "").encode()
        gone = np.zeros(len(b) + 1, bool)
        for k in range(len(b) - width + 1):
            if seen.setdefault(b[k : k + width], (i, k)) != (i, k):
                gone[k : k + width] = True
        edges = np.flatnonzero(np.diff(gone.astype(int), prepend=0))
        spans = list(zip(edges[::2].tolist(), edges[1::2].tolist()))
        out[i] = (len(b), int(gone.sum()), spans, bytes(np.frombuffer(b, np.uint8)[~gone[:-1]]))
    return out


def got(df):
    return {r.doc_id: (r.n_bytes, r.n_removed, [tuple(s) for s in r.spans], bytes(r.kept)) for r in df.collect()}


def test_documents(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    want = {i: (n, m, len(s), hashlib.sha256(k).hexdigest()) for i, (n, m, s, k) in brute(rows, 100).items()}
    assert {r[0]: tuple(r[1:]) for r in op2_suffix_dedup(spark, SF).collect()} == want


def texts(seed, n, alphabet="ab "):
    rng = random.Random(seed)
    blocks = ["".join(rng.choice(alphabet) for _ in range(rng.randint(3, 60))) for _ in range(12)]
    return [(i, "".join(rng.choice(blocks) for _ in range(rng.randint(0, 8)))) for i in range(n)]


def test_small_windows_and_edges(spark):
    for seed, alphabet in ((1, "ab "), (2, "abcdefghijkl é"), (3, "a")):
        rows = texts(seed, 60, alphabet) + [(100, None), (101, ""), (102, "x"), (103, "ab" * 300), (104, "ab" * 300)]
        df = spark.createDataFrame([(*r, 0, "s") for r in rows], "doc_id long, text string, start int, spans string")
        assert got(remove_repeats(df, width=20, gram=8)) == brute(rows, 20)
    assert remove_repeats(df.limit(0)).count() == 0


def test_repeated_rows_are_one_place(spark):
    rng = random.Random(4)
    text = "".join(rng.choice("abcdefgh ") for _ in range(400))
    rows = remove_repeats(spark.createDataFrame([(1, text), (1, text), (2, text)], "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.n_removed) for r in rows) == [(1, 0), (1, 0), (2, 400)]


def test_hot_passage_with_changing_neighbours(spark):
    rng = random.Random(6)
    line = "".join(rng.choice("abcdefgh ") for _ in range(130))
    rows = [(i, "".join(rng.choice("abcdefgh ") for _ in range(150)) + line + "".join(rng.choice("abcdefgh ") for _ in range(90))) for i in range(400)]
    assert got(remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(8))) == brute(rows, 100)


def test_long_text_is_cut_into_overlapping_pieces(spark, monkeypatch):
    import exemplar.llm.suffix_dedup as m
    from exemplar.llm.textbytes import text_bytes

    rng = random.Random(7)
    text = "".join(rng.choice("abcd") for _ in range(5000))
    data = np.frombuffer((text + text).encode(), np.uint8)
    monkeypatch.setattr(m, "CHUNK", 700)
    monkeypatch.setattr(m, "pieces", lambda b: [(0, 1)])
    starts = []
    for own, _ in m._long_pieces(np.array([0, len(data)]), 20):
        _, s, n, *_ = m.runs_of(data[own[0] : own[-1]], own - own[0], 20, 8)
        starts += [x for a, k in zip((s + own[0]).tolist(), n.tolist()) for x in range(a, a + k)]
    assert starts == list(range(len(data) - 19)) and text_bytes is not None


def test_multikey_sort():
    rng = random.Random(8)
    words = [bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 20))) for _ in range(500)]
    rows, sizes = np.zeros((500, 20), np.uint8), np.array([len(w) for w in words])
    for i, w in enumerate(words):
        rows[i, : len(w)] = np.frombuffer(w, np.uint8)
    order, tied = multikey_sort(rows, sizes)
    assert [words[i] for i in order] == sorted(words)
    assert tied.tolist() == [k > 0 and words[order[k]] == words[order[k - 1]] for k in range(500)]
