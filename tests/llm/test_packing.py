import random
import zlib
from collections import defaultdict

import numpy as np
from tokenizers import Tokenizer

from exemplar.llm.packing import best_fit, lower_bound, op5_best_fit_packing, pack, places, plan_sequences
from exemplar.llm.wordbpe import vocabulary_path

SF = "/root/testdata/sf0.001"


def check(rows, docs, capacity):
    tok = Tokenizer.from_file(vocabulary_path())
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_seq[r.sequence_id].append(r)
    assert set(by_doc) == {i for i, _ in docs}
    for i, t in docs:
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 0]
        own = sorted(by_doc[i], key=lambda r: r.piece)
        assert [r.piece for r in own] == list(range(-(-len(ids) // capacity)))
        for r in own:
            part = np.array(ids[r.start : r.start + r.length], "<u4")
            assert r.start == r.piece * capacity and len(part) == r.length == min(capacity, len(ids) - r.start)
            assert r.ids_crc32 == zlib.crc32(part.tobytes())
    for own in by_seq.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= capacity
    return len(by_seq)


def test_documents(spark):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    rows = op5_best_fit_packing(spark, SF).collect()
    n = check(rows, docs, 2048)
    assert n <= -(-sum(r.length for r in rows) // 2048) + 1


def test_edges(spark):
    rows = [(1, None, 5), (2, "", 5), (3, "a b c d e f g h i j k", 5), (4, "a", 5), (5, "a", 5), (6, "x y z", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, length int")
    assert check(pack(df, 4).collect(), [r[:2] for r in rows], 4) == 6
    assert pack(df.limit(0)).count() == 0


def fewest(lengths, capacity):
    """The fewest sequences, by trying all placements."""
    best = [len(lengths)]

    def go(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(lengths):
            best[0] = len(bins)
            return
        for room in set(bins):
            if room >= lengths[i]:
                k = bins.index(room)
                go(i + 1, bins[:k] + [room - lengths[i]] + bins[k + 1 :])
        go(i + 1, [*bins, capacity - lengths[i]])

    go(0, [])
    return best[0]


def test_plans_against_exhaustive_search():
    rng, optimal, fitted = random.Random(5), 0, 0
    for _ in range(60):
        lengths = sorted((rng.randint(2, 18) for _ in range(10)), reverse=True)
        counts = {k: lengths.count(k) for k in set(lengths)}
        plan, least = plan_sequences(counts, 20), fewest(lengths, 20)
        n = sum(line.times for line in plan)
        packed = sorted((s for line in plan for s, k in line.filling for _ in range(k * line.times)), reverse=True)
        assert packed == lengths and all(sum(s * k for s, k in line.filling) <= 20 for line in plan)
        assert lower_bound(counts, 20) <= least <= n <= sum(line.times for line in best_fit(counts, 20))
        optimal, fitted = optimal + (n == least), fitted + (sum(line.times for line in best_fit(counts, 20)) == least)
    assert optimal == 60 and optimal >= fitted


def test_places_are_each_taken_once():
    plan = plan_sequences({1500: 7, 548: 5, 274: 6, 100: 41})
    cols = places(plan)
    assert cols["n"].sum() == 59
    for size, n in ((1500, 7), (548, 5), (274, 6), (100, 41)):
        own = cols["size"] == size
        assert cols["n"][own].sum() == n and sorted(cols["start"][own]) == sorted(np.cumsum(cols["n"][own]) - cols["n"][own])


def test_search_reaches_fillings_off_the_longest_pieces():
    for lengths, capacity in (
        ([64, 54, 43, 42, 36, 35, 29, 25, 22, 19, 18, 11], 100),
        ([53, 51, 50, 48, 48, 42, 38, 37, 33, 31, 30, 16, 12, 8], 100),
        ([58, 55, 52, 45, 40, 40, 38, 36, 32, 30, 24, 24, 20], 100),
    ):
        plan = plan_sequences({k: lengths.count(k) for k in lengths}, capacity)
        assert sorted((s for line in plan for s, k in line.filling for _ in range(k * line.times)), reverse=True) == lengths
        assert sum(line.times for line in plan) == fewest(lengths, capacity)


def test_fillings_are_the_undominated_ones():
    from itertools import combinations

    from exemplar.llm.packing import _Stock, fillings

    rng = random.Random(2)
    for _ in range(150):
        lengths = sorted((rng.randint(1, 14) for _ in range(9)), reverse=True)
        rest = lengths[1:]
        want = set()
        for n in range(len(rest) + 1):
            for own in set(combinations(rest, n)):
                free = 20 - lengths[0] - sum(own)
                left = list(rest)
                for s in own:
                    left.remove(s)
                swaps = [(x, part) for x in set(left) for m in range(len(own) + 1) for part in combinations(own, m) if part != (x,)]
                if free >= 0 and not any(sum(part) <= x <= sum(part) + free for x, part in swaps):
                    want.add(tuple(sorted([lengths[0], *own], reverse=True)))
        stock = _Stock({k: lengths.count(k) for k in lengths})
        found = [tuple(s for s, n in f for _ in range(n)) for f in fillings(stock, 20, 20, None, [10**6])]
        assert len(found) == len(set(found)) and set(found) == want
        assert [sum(f) for f in found] == sorted((sum(f) for f in found), reverse=True)
