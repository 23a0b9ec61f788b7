import random

from pyspark.sql import functions as F

import corpus_pipeline
from corpus_pipeline import STAGES

from test_minmax_dedup import brute as groups
from test_packing import check
from test_quality_rules import brute as statistics
from test_suffix_dedup import brute as repeats

SF = "/root/testdata/sf0.001"


def test_every_stage_against_its_brute_force_part(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, []
    for k, (name, stage) in enumerate(STAGES):
        before = {r.doc_id: r.text for r in docs.collect()}
        out = stage(spark, docs, SF)
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen.append((before, docs.collect()))
        if k < len(STAGES) - 1:
            assert docs.columns == columns
    (start, good), (kept_in, kept), (whole, cut), (named, private), (last, packed) = seen
    assert all(not statistics(r.text)[5] for r in good) and {r.doc_id for r in good} <= set(start)
    failed = {i for i, t in start.items() if statistics(t)[5]}
    assert not failed & {r.doc_id for r in good} and len(good) > 0.5 * len(start)
    want = groups(sorted(kept_in.items()))
    assert {r.doc_id for r in kept} == {i for i, (_, _, head) in want.items() if head}
    rest = repeats(sorted(whole.items()), 100)
    assert {r.doc_id: r.text for r in cut} == {i: v[3].decode("utf-8", "ignore") for i, v in rest.items()}
    assert {r.doc_id for r in private} == set(named)
    check(packed, sorted(last.items()), 2048)


def test_stage_names_and_run():
    assert len(STAGES) == 5 and len({n for n, _ in STAGES}) == 5 and callable(corpus_pipeline.run)


def test_repeated_and_null_ids_through_the_stages(spark):
    long = [" ".join(f"{p}{i}" for i in range(60)) for p in "abcdef"]
    rows = [(1, long[0]), (1, long[0]), (1, long[1]), (2, long[2]), (2, long[2] + " end"), (None, long[3]), (None, long[3]), (None, long[4]), (3, long[4]), (None, None), (4, None), (4, "")]
    docs = spark.createDataFrame([(i, t, "en", "x", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    stages = dict(STAGES)
    out = stages["near_duplicates"](spark, docs, SF)
    assert out.columns == docs.columns
    kept = [(r.doc_id, r.text) for r in out.collect()]
    order = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    loose = [r for r in kept if r[0] != 2]
    assert sorted(loose, key=order) == sorted([(1, long[0]), (1, long[1]), (3, long[4]), (None, long[3]), (None, None), (4, None), (4, "")], key=order)
    assert [r for r in kept if r[0] == 2] in ([(2, long[2])], [(2, long[2] + " end")])
    cut = stages["repeated_substrings"](spark, docs, SF)
    assert cut.columns == docs.columns
    found = [(r.doc_id, r.text, r.n_chars) for r in cut.collect()]
    assert sorted((r[0] or 0) for r in found) == sorted((i or 0) for i, _ in rows)
    assert all(len(t) == n for _, t, n in found)
    # Of each text one copy stays whole.
    assert sorted(t for i, t, _ in found if i in (1, None, 3) and len(t) > 60) == sorted([long[0], long[1], long[3], long[4]])
    assert (3, long[4], len(long[4])) in found


def test_ids_of_rows_that_stand_alone_are_their_keys(spark):
    from exemplar.llm.common import row_keys

    df = spark.createDataFrame([(5, "a"), (7, "b"), (7, "c"), (None, "d"), (-3, "e")], "doc_id long, text string")
    keys = [(r.doc_id, r._row) for r in row_keys(df).collect()]
    assert len({k for _, k in keys}) == 5 and {(5, 5), (-3, -3), (7, 7)} <= set(keys)
    assert sorted(k for i, k in keys if i != k) == [8, 9]


SHAPE = "doc_id long, text string, lang string, source string, n_chars long, n_words long, entities string, kept boolean, _row string"


def test_stages_on_nothing_nulls_and_clashing_columns(spark):
    words = [" ".join(f"{p}{i}" for i in range(40)) for p in "abc"]
    rows = [(i, t, None, "s", None, 7, "e", False, "r") for i, t in enumerate([words[0], words[0], words[1], None, "", words[2] + " x@y.zz"])] + [(None, words[1], None, None, None, None, None, None, None)]
    docs = spark.createDataFrame(rows, SHAPE)
    stages = dict(STAGES)
    good = stages["quality_rules"](spark, docs, SF)
    assert good.columns == docs.columns and sorted(r.text for r in good.collect()) == sorted(r[1] for r in rows if r[1])
    assert all(r.n_words in (7, None) and r.entities in ("e", None) for r in good.collect())
    for name in ("near_duplicates", "repeated_substrings", "personal_data"):
        out = stages[name](spark, docs, SF)
        assert out.columns == docs.columns, name
        assert stages[name](spark, docs.limit(0), SF).count() == 0
    assert stages["quality_rules"](spark, docs.limit(0), SF).count() == 0 and stages["packing"](spark, docs.limit(0), SF).count() == 0
    packed = stages["packing"](spark, docs, SF).collect()
    assert len(packed) == len(rows) and {r.doc_id for r in packed} == {r[0] for r in rows}


def test_stages_on_a_very_long_text(spark):
    rng = random.Random(2)
    long = " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 9))) for _ in range(60_000))
    docs = spark.createDataFrame([(1, long), (2, long[: len(long) // 2] + " tail of its own"), (3, "short text of a few words")], "doc_id long, text string")
    stages = dict(STAGES)
    kept = stages["near_duplicates"](spark, docs, SF).collect()
    assert {r.doc_id for r in kept} == {1, 2, 3}
    cut = {r.doc_id: r.text for r in stages["repeated_substrings"](spark, docs.withColumn("n_chars", F.lit(0).cast("long")), SF).collect()}
    assert cut[1] == long and len(cut[2]) < 100 and cut[3] == "short text of a few words"
    pieces = stages["packing"](spark, docs, SF).collect()
    assert sum(r.length for r in pieces if r.doc_id == 1) > 2048 and all(r.length <= 2048 for r in pieces)
