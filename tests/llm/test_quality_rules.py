import random
import re

from exemplar.llm.quality_rules import FEATURES, Condition, Rule, judge, labelled_rows, learn, op4_quality_rules, statistics, verdict

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")


def brute(text):
    text = text or ""
    words = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    seen, covered = {}, set()
    for i in range(len(words) - 7):
        seen.setdefault(tuple(words[i : i + 8]), []).append(i)
    for at in seen.values():
        if len(at) > 1:
            covered |= {k for i in at for k in range(i, i + 8)}
    n = len(words)
    failed = n < 20 or 100 * len(covered) > 30 * n
    return n, sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered), failed


def test_statistics_match_brute_force(spark):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    for r in op4_quality_rules(spark, SF).collect():
        assert tuple(r[1:7]) == brute(docs[r.doc_id])
        assert not (r.base_failed and r.kept)


def test_edges(spark):
    texts = [None, "", "\n\n", "a", "a b c d e f g h " * 2, "x " * 40, "one\ntwo\none\n \n \none", "é#\tü*", "  \x85", " ".join(map(str, range(30))) * 2, " ".join(map(str, range(25)))]
    df = spark.createDataFrame([(i, t, 7) for i, t in enumerate(texts)] * 2, "doc_id long, text string, n_syms int")
    got = statistics(df).collect()
    assert len(got) == 2 * len(texts)
    for r in got:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == brute(texts[r.doc_id])[:5]
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert all(r.kept != r.base_failed for r in judge(df, labels).collect())
    assert judge(df.limit(0), labels).count() == 0


def test_learns_planted_rules_and_expression_agrees(spark):
    rng = random.Random(2)
    rows = [{f: rng.random() for f in FEATURES} for _ in range(900)]
    for r in rows:
        r["bad"] = int(r["symbol_share"] > 0.8 or (r["mean_word"] <= 0.3 and r["upper_share"] > 0.7))
    rules = learn(rows)
    said = [any(rule.covers(r) for rule in rules) for r in rows]
    assert sum(s == bool(r["bad"]) for s, r in zip(said, rows)) > 0.97 * len(rows)
    df = spark.createDataFrame([tuple(r[f] for f in FEATURES) for r in rows], ", ".join(f"{f} double" for f in FEATURES))
    assert [not r.ok for r in df.select(verdict(rules).alias("ok")).collect()] == said
    assert learn([]) == [] and learn([r for r in rows if not r["bad"]]) == []


def test_pruned_condition_order_is_kept(spark):
    rule = Rule((Condition("n_words", True, 3.0), Condition("mean_word", False, 2.5)))
    assert rule.covers({"n_words": 4, "mean_word": 2.5}) and not rule.covers({"n_words": 3, "mean_word": 1.0})


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    rows = labelled_rows(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    rules = learn(rows[: len(rows) * 2 // 3])
    rest = rows[len(rows) * 2 // 3 :]
    right = sum(any(rule.covers(r) for rule in rules) == bool(r["bad"]) for r in rest)
    clean = [r for r in rest if not r["bad"]]
    assert right >= 0.95 * len(rest)
    assert sum(any(rule.covers(r) for rule in rules) for r in clean) <= 0.02 * len(clean)
