import re

import pytest

from exemplar.llm.minmax_dedup import near_duplicates

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")


def word_set(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if 0 < len(words) < 5:
        return {tuple(words)}
    return {tuple(words[i : i + 5]) for i in range(len(words) - 4)}


def brute(rows):
    sets = [(i, word_set(t)) for i, t in rows]
    root = {i: i for i, _ in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                x, y = sorted((find(i), find(j)))
                root[y] = x
    return {i: (len(s), find(i), find(i) == i) for i, s in sets}


def got(df):
    return {r[0]: tuple(r[1:]) for r in df.select("doc_id", "n_shingles", "component_id", "kept").collect()}


def test_matches_brute_force_on_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    assert got(near_duplicates(docs)) == brute(rows)


def test_chain_edges_short_null_and_blank(spark):
    words = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(words[2 * i :] + [f"x{j}" for j in range(2 * i)])) for i in range(6)]
    rows += [(10, None), (11, ""), (12, " \t\n"), (13, "one two"), (14, "ONE\ttwo"), (15, "one two three"), (16, "é É"), (17, "É É"), (18, "a b c d e"), (19, "a b c d e")]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, component_id string")
    assert got(near_duplicates(docs)) == brute(rows)


@pytest.mark.parametrize("n", [0, 1])
def test_empty_table(spark, n):
    docs = spark.createDataFrame([(1, "a b c d e f")][:n], "doc_id long, text string")
    assert near_duplicates(docs).count() == n


def test_large_group_of_near_copies(spark):
    base = [f"w{i}" for i in range(100)]
    rows = [(i, " ".join(base[:50] + [f"own{i}"] + base[51:])) for i in range(300)]
    assert {v[1] for v in got(near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))).values()} == {0}
