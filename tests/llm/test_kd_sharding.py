import zlib
from collections import defaultdict

import pytest

from exemplar.llm.kd_sharding import op8_kd_sharding, shard


def check(rows, docs, shards=8):
    assert sorted((r.doc_id, r.size, r.text_crc32) for r in rows) == sorted((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in docs)
    by = defaultdict(list)
    for r in rows:
        assert r.law == "bytes" and r.grown_shard is None and 0 <= r.shard < shards
        by[r.shard].append(r)
    for own in by.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    sizes = [sum(r.size for r in by[k]) for k in range(shards)]
    largest = max((r.size for r in rows), default=0)
    # A split misses its median by half a document or a fifty-thousandth of its node; errors of upper levels are halved.
    assert all(abs(s - sum(sizes) / shards) <= largest + 1e-4 * sum(sizes) + 1 for s in sizes)


def test_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").collect()
    check(op8_kd_sharding(spark, "/root/testdata/sf0.001").collect(), docs)


@pytest.mark.parametrize("rows", [[], [(1, "a")], [(i, "same text") for i in range(1000)], [(7, "again")] * 40, [(i, None if i % 3 else "x" * (i % 50)) for i in range(600)]])
def test_edges(spark, rows):
    df = spark.createDataFrame([(*r, "hot", None, 3) for r in rows], "doc_id long, text string, source string, lang string, size int")
    got = shard(df).collect()
    if len({r[0] for r in rows}) > 8:
        check(got, rows)
    else:
        assert len(got) == len(rows)


def test_target_bytes_gives_the_number_of_leaves(spark):
    df = spark.createDataFrame([(i, "x" * 99) for i in range(600)], "doc_id long, text string")
    got = shard(df, target_bytes=12_000).collect()
    assert {r.shard for r in got} == set(range(5))
    check(got, [(i, "x" * 99) for i in range(600)], shards=5)


def test_nulls_ties_and_a_very_long_text(spark):
    rows = [(None, "x" * 500, None, None)] * 30 + [(i % 7, "tie " * 40, "s", "en") for i in range(300)] + [(1000 + i, None, "s", None) for i in range(50)] + [(5, "", "", "")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")
    got = shard(df).collect()
    assert len(got) == len(rows) and sorted(r.size for r in got) == sorted(len(r[1] or "") + 1 for r in rows)
    long = spark.createDataFrame([(0, "y" * 400_000)] + [(i, "z" * 99) for i in range(1, 800)], "doc_id long, text string")
    by = {}
    for r in shard(long).collect():
        by[r.shard] = by.get(r.shard, 0) + r.size
    assert max(by.values()) <= 400_001 + 80_000 and len(by) >= 5  # the half with the long text has nothing to split
