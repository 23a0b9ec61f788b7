import pytest
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from exemplar.engine import Engine
from exemplar.operators import baselines, codeindex, entropy, mapping, metrics, patterns, rank, services
from exemplar.operators.graph import connected_components
from exemplar.operators.mapping import bloom_false_positive_rate, lookup_upper_bound, mine_mappings
from exemplar.plans.tasks import TASKS

SF = "/root/testdata/sf0.001"


def test_components(spark):
    edges = [(1, 2), (2, 3), (7, 8), (9, 9), (None, 4), (30, 29), (29, 28), (28, 3)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 28: 1, 29: 1, 30: 1, 7: 7, 8: 7}
    chain = spark.createDataFrame([(i, i + 1) for i in range(60)], "src long, dst long")
    assert {r.component for r in connected_components(chain).collect()} == {0}
    assert connected_components(chain.limit(0)).count() == 0


def test_code_analysis(spark):
    files = codeindex.corpus(spark)
    static = {(r.fn, tuple(r.args)) for r in codeindex.propagate_constants(files).collect()}
    assert {("leap", ("2015-04-03",)), ("check", ("2000-01-01",)), ("check", ("1999-12-31",)), ("last_name", ("Mary Ann Jones",)), ("area", ("12", "3", "cm"))} <= static
    lifted = {r.fn: r for r in codeindex.lift_constants(files).collect()}
    space = {}
    exec(lifted["fixed_lifted_1"].source, space)
    assert space["fixed_lifted_1"]("2015-06-01") is False and space["fixed_lifted_1"]("2016-06-01") is True
    exec({r.fn: r.source for r in codeindex.slice_intermediates(files).collect()}["fixed_2"], space)
    assert space["fixed_2"]() == 2015
    seen = {(r.fn, tuple(r.args)) for r in codeindex.trace_arguments(files).collect()}
    assert {("check", ("2000-01-01",)), ("check", ("1999-12-31",)), ("last_name", ("Ann Carter",)), ("to_cm", ("2.5",)), ("Person.short", ()), ("slug", ("A Title, Here",))} - {("Person.short", ())} <= seen
    assert not any(f == "forever" for f, _ in seen)
    assert files.count() - codeindex.license_filter(files).count() == 1
    assert {r.fn for r in codeindex.validate(codeindex.extract_functions(files)).collect()} & {"many", "main"} == set()


def test_functions_of_code_run_in_a_box(spark):
    bad = [
        ("r", "net.py", "MIT License", "import socket\n\n\ndef f(x):\n    return socket.socket()\n"), ("r", "file.py", "MIT License", "import io\n\n\ndef f(x):\n    return io.open('/etc/hosts').read()\n"),
        ("r", "priv.py", "MIT License", "def f(x):\n    return x.__class__.__mro__\n"), ("r", "loop.py", "MIT License", "def f(x):\n    while x:\n        pass\n    return 'done'\n"),
        ("r", "late.py", "MIT License", "import decimal\n\n\ndef f(x):\n    return decimal.sys\n"), ("r", "ok.py", "MIT License", "def f(x):\n    return {'a': [x, 1], 'b': None, 'c': 2.5}\n"),
    ]
    files = spark.createDataFrame(bad, "repo_id string, path string, license string, source string")
    names = ["net", "file", "priv", "loop", "late", "ok"]
    rows = spark.createDataFrame([(f"code:{n}/f", x, i) for n in names for i, x in enumerate(["v", None, ""])], "fn_id string, input string, k int")
    got = {(r.fn_id[5:-2], r.k): (r.status, r.env) for r in codeindex.call_functions(rows, codeindex.invocable(files), timeout=3.0).collect()}
    assert all(got[n, 0][0] == "error" for n in ("net", "file", "priv")) and got["loop", 0][0] == "timeout" and got["loop", 2] == ("ok", {"code:loop/f.value": "done"})
    assert got["ok", 0] == ("ok", {"code:ok/f.a.0": "v", "code:ok/f.a.1": "1", "code:ok/f.c": "2.5"}) and all(got[n, 1] == ("null", {}) for n in names)
    assert codeindex.call_functions(rows.limit(0), codeindex.invocable(files)).count() == 0


def test_slices_keep_loops_and_branches(spark):
    source = "def f(n):\n    total = 0\n    other = 5\n    for i in range(n):\n        total += i\n    if n > 3:\n        sign = 'big'\n    else:\n        sign = 'small'\n    return total\n"
    files = spark.createDataFrame([("r", "a.py", "MIT", source)], "repo_id string, path string, license string, source string")
    made = {r.fn: r.source for r in codeindex.slice_intermediates(files).collect()}
    space = {}
    for s in made.values():
        exec(s, space)
    assert sorted((space[n](5), "other" in made[n]) for n in made if isinstance(space[n](5), int)) == [(4, False), (5, True), (10, False)] and "big" in {space[n](5) for n in made}


def test_baselines_solve_what_they_can_and_no_more():
    upper = ([("ab", "AB"), ("cd e", "CD E")], [("x", "X")])
    assert baselines.menu(*upper) and not baselines.input_only(*upper)
    area = ([("(206) 555-1", "206"), ("(425) 555-2", "425")], [("(360) 555-3", "360")])
    assert baselines.input_only(*area) and baselines.string_pbe(*area) and not baselines.menu(*area)
    assert baselines.reshape([("a-b", "b"), ("c-d", "d")], [("e-f", "f")])
    tables = dict(baselines._reshapes((("a", "x", ""), ("", "y", "z"))))
    assert tables["fill", 0] == (("a", "x", ""), ("a", "y", "z")) and tables["fold", 1] == (("a", "x"), ("a", ""), ("", "y"), ("", "z")) and tables["delete", 0] == (("a", "x", ""),)
    assert tables["transpose",] == (("a", ""), ("x", "y"), ("", "z")) and dict(baselines._reshapes((("k", "1"), ("k", "2"))))["unfold",] == (("k", "1", "2"),)
    assert dict(baselines._reshapes((("12",), ("ab",))))["divide", 0, "[0-9]+"] == (("12", ""), ("", "ab"))
    shift = ([("10", "13"), ("29", "32")], [("38", "41")])
    assert not any(f(*shift, **({"timeout_s": 2.0} if n == "reshape" else {})) for n, f in baselines.SOLVERS.items())


def test_patterns_of_a_corpus(spark):
    rows = [("t", "d", f"2015-0{i % 9 + 1}-1{i % 10}", 1) for i in range(40)] + [("t", "n", f"ab{i}", 1) for i in range(5)] + [("t", "long", "x" * 300, 1)]
    corpus = patterns.prune_long_text(spark.createDataFrame(rows, "source_table string, source_col string, value string, n int"))
    assert corpus.where("source_col = 'long'").count() == 0
    sigs = patterns.signatures(corpus)
    assert sigs.count() == 2
    for linkage in ("single", "leader", "complete"):
        assert patterns.cluster_patterns(sigs, linkage=linkage).select("cluster_id").distinct().count() == 2
    sample = patterns.sample_representatives(corpus, patterns.cluster_patterns(sigs), per_cluster=3)
    assert sample.count() == 6 and sample.collect() == patterns.sample_representatives(corpus, patterns.cluster_patterns(sigs), per_cluster=3).collect()
    assert patterns.cluster_report(sigs, patterns.cluster_patterns(sigs)).first().representative.startswith("2015")


def test_mappings_and_services(spark):
    df = spark.createDataFrame([("a", "x"), ("b", "x"), ("c", "y"), ("a", "x")], "l string, r string")
    assert {r.map_id for r in mine_mappings(df, "m", ["l", "r"], 1).collect()} == {"m.l->r"}
    ex = spark.createDataFrame([("t", "a", "x"), ("t", "c", "y"), ("u", "a", "y")], "task_id string, input string, output string")
    assert {r.task_id: r.solved for r in lookup_upper_bound(ex, mine_mappings(df, "m", ["l", "r"], 1)).collect()} == {"t": True, "u": False}
    assert bloom_false_positive_rate(1000) < 1e-6
    urls = spark.createDataFrame([(f"http://h.org/en/item/{i}?id={i}",) for i in range(9)], "url string")
    r = services.induce_url_templates(urls).first()
    assert r.url_template == "//h.org/en/item/{p2}/id={p3}" and r.params == [2, 3]


def test_rankers_and_measures(spark):
    ex = spark.createDataFrame([("t", i, f"2015-04-0{i + 1}", "x", "train") for i in range(3)], "task_id string, row_idx int, input string, output string, split string")
    index = rank.example_index(spark)
    assert rank.rank_by_pattern(ex, index, 1).first().fn_id == "date"
    tokens = spark.createDataFrame([("ab c", "AB C")], "a string, b string").select(rank.describe_io(F.col("a"), F.col("b")).alias("t")).first().t
    assert set(tokens) == {"delete:lower", "insert:upper", "update:case"}
    res = spark.createDataFrame([("t", "s", True), ("u", "s", False)], "task_id string, system string, solved boolean")
    cats = spark.createDataFrame([("t", "demo"), ("u", "qa")], "task_id string, category string")
    assert {(r.category, r.n_solved, r.percent) for r in metrics.precision(res, cats).collect()} == {("demo", 1, 100.0), ("qa", 0, 0.0), ("all", 1, 50.0)}
    assert len(TASKS) == 239 and len({(t[0], t[1]) for t in TASKS}) == len(TASKS)


def test_pattern_rank_is_the_least_distance_to_any_argument(spark):
    from exemplar.functions.pattern import align, sequence_of

    rows = [("a", "2015-04-03"), ("a", "x@y.zz"), ("b", "(206) 555-0199"), ("c", "12"), ("d", None), ("e", "")]
    ex = spark.createDataFrame([(t, i, v, "o", "train") for i, (t, v) in enumerate(rows)], "task_id string, row_idx int, input string, output string, split string")
    index = rank.example_index(spark)
    args = [(r.fn_id, r.value) for r in index.collect()]
    got = {(r.task_id, r.fn_id): r.score for r in rank.rank_by_pattern(ex, index, 99).collect()}
    for t in "abc":
        for fn in {f for f, _ in args}:
            pairs = [(sequence_of(v), sequence_of(a)) for k, v in rows if k == t for f, a in args if f == fn]
            alike = [align(u, v) for u, v in pairs if 0.1 * len(v) <= len(u) <= 10 * len(v) + 1]
            if alike and min(alike) < 0.5:
                assert abs(got[t, fn] - min(alike)) < 1e-9, (t, fn)
    assert rank.rank_by_pattern(ex.limit(0), index, 5).count() == 0


def test_edit_scripts():
    assert rank.edit_script("abc", "ABC") == ["update:lower>upper"] and rank.edit_script("a-1", "a1") == ["delete:punct"]
    assert rank.edit_script("", "") == [] and rank.edit_script("a b", "a  b9") == ["insert:blank", "insert:digit"]


def test_ratio_ranker_finds_the_conversion(spark):
    rows = [("in", "10", "25.40"), ("in", "3.5", "8.89"), ("f", "50", "10.00"), ("f", "-40", "-40.00"), ("no", "1", "x"), ("no", "2", "4"), ("null", None, "1")]
    ex = spark.createDataFrame([(t, i, x, y, "train") for i, (t, x, y) in enumerate(rows)], "task_id string, row_idx int, input string, output string, split string")
    top = {(r.task_id, r.fn_id) for r in rank.rank_by_ratio(ex, 5).collect()}
    assert {("in", "convert_in_cm"), ("f", "convert_F_C")} <= top and not {t for t, _ in top} & {"no", "null"}


def test_engine_solves_by_ranking_running_and_searching(spark):
    source = "def vow(text):\n    return {'n': sum(c in 'aeiou' for c in text), 'rest': text[1:]}\n\n\ndef main():\n    return vow('two words')\n"
    code = spark.createDataFrame([("r", "v.py", "MIT License", source)], "repo_id string, path string, license string, source string")
    table = spark.createDataFrame([("red", '{"code": {"hex": "#f00"}}'), ("blue", '{"code": {"hex": "#00f"}}'), ("green", '{"code": {"hex": "#0f0"}}'), (None, "{}")], "key string, body string")
    maps = spark.createDataFrame([("m", "#f00", "warm"), ("m", "#00f", "cold"), ("m", "#0f0", "fresh"), ("n", "a", "b")], "map_id string, lhs string, rhs string")
    e = Engine(spark).register("code", code).register("service", services.Service("colours", table)).register("mapping", maps)
    tasks = {
        "code": [("banana", "3 vowels"), ("cherry", "1 vowels"), ("aeiou", "5 vowels"), ("dry", "0 vowels")],
        "service": [("red", "f00"), ("blue", "00f"), ("green", "0f0"), ("red", "f00")],
        "chain": [("red", "WARM"), ("blue", "COLD"), ("green", "FRESH"), ("blue", "COLD")],
        "text": [("a-b", "b a"), ("cc-d", "d cc"), ("e-ff", "ff e"), ("g-h", "h g")],
        "hopeless": [("a", "zq"), ("b", "k3"), ("c", "p"), ("d", "r")],
        "nulls": [("a", None), ("b", "x"), (None, "y"), ("d", "r")],
    }
    rows = [(t, i, x, y, "train" if i < 3 else "test") for t, pairs in tasks.items() for i, (x, y) in enumerate(pairs)]
    ex = spark.createDataFrame(rows, "task_id string, row_idx int, input string, output string, split string")
    got = {r.task_id: r for r in e.solve(ex).where("l2_rank = 1").collect()}
    assert {t: r.solved for t, r in got.items()} == {"code": True, "service": True, "chain": True, "text": True, "hopeless": False, "nulls": False}
    assert got["code"].functions[0].startswith("code:v/") and len(got["code"].functions) == 1 and got["service"].functions == ["svc:colours"] and got["text"].functions == []
    from exemplar.plans.program import from_json

    for t in ("code", "service", "chain", "text"):
        df = spark.createDataFrame([(x, y, "k") for x, y in tasks[t]] + [(None, None, "k")], "input string, want string, output string")
        out = e.apply(df, from_json(got[t].program), "input")
        assert all(r.output == r.want for r in out.collect()) and sorted(out.columns) == ["input", "output", "want"]
    assert e.solve(ex.limit(0)).count() == 0
    assert {r.shape: r.n for r in e.profile(spark.createDataFrame([("a1",), ("b2",), ("-",), (None,)], "v string"), "v").collect()} == {"L1D1": 2, "-": 1, None: 1}


def test_average_linkage_and_blocking(spark, monkeypatch):
    import random

    from exemplar.functions.pattern import align, parse_signature, sequence_of

    rng = random.Random(9)
    values = ["".join(rng.choice(["a", "7", "-", " ", "/", "ab", "12"]) for _ in range(rng.choice([3, 4, 25, 26]))) for _ in range(60)]
    sigs = patterns.signatures(spark.createDataFrame([(v, "t", "c") for v in values], "value string, source_table string, source_col string"))
    rows = {r.sig_hash: r.signature for r in sigs.collect()}
    for tau in (0.09, 0.2):
        got = {(r.a, r.b): r.distance for r in patterns.near_signatures(sigs, tau).collect()}
        want = {(a, b): d for a in rows for b in rows if a < b and rows[a] and rows[b] and (d := align(parse_signature(rows[a]), parse_signature(rows[b]))) <= tau}
        assert got.keys() == want.keys() and all(abs(got[k] - d) < 1e-9 for k, d in want.items())
    near = spark.createDataFrame([(1, 2, 0.02), (2, 3, 0.05), (1, 3, 0.08), (3, 4, 0.06), (7, 8, 0.09)], "a long, b long, distance double")
    some = spark.createDataFrame([(i, 1) for i in range(1, 10)], "sig_hash long, n_values long")
    monkeypatch.setattr(patterns, "near_signatures", lambda *_: near)
    got = {r.sig_hash: r.cluster_id for r in patterns.cluster_patterns(some, linkage="average").collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5, 6: 6, 7: 7, 8: 7, 9: 9} and sequence_of("") == ()


def test_core_tables_with_nulls_repeats_and_nothing(spark):
    pages = spark.createDataFrame([(1, None, None), (2, "http://a.b/c?x=1", '{"a": 1}'), (2, "http://a.b/c?x=1", '{"a": 1}'), (3, "not a url", "")], "page_id int, url string, html string")
    assert [(r.page_id, r.is_service) for r in services.classify_services(pages).orderBy("page_id").collect()] == [(1, False), (2, True), (2, True), (3, False)]
    assert services.induce_url_templates(pages.select("url"), min_urls=1).count() == 1 and services.induce_url_templates(pages.select("url").limit(0)).count() == 0
    df = spark.createDataFrame([("a", "x"), (None, "y"), ("b", None), ("a", "x")], "l string, r string")
    mined = mine_mappings(df, "m", ["l", "r"], 1)
    assert {(r.map_id, r.lhs, r.rhs, r.support) for r in mined.collect()} == {("m.l->r", "a", "x", 2), ("m.r->l", "x", "a", 2)}
    blooms = mapping.build_blooms(mined)
    asked = spark.createDataFrame([("t", "x"), ("u", "zz"), ("v", None)], "task_id string, output string")
    assert [(r.task_id, r.map_id) for r in mapping.probe_mappings(asked, blooms, mined).collect()] == [("t", "m.l->r")]
    assert mapping.build_blooms(mined.limit(0)).count() == 0
    outcomes = entropy.execute_matrix(spark.createDataFrame([(None,), ("",), ("2015-01-01",), ("2015-01-01",)], "value string"), functions=["date"])
    profile = {r.attr: r for r in entropy.classify_regime(entropy.outcome_entropy(outcomes)).collect()}
    assert profile["year"].n_inputs == 4 and profile["year"].n_accepted == 2
    assert entropy.outcome_entropy(outcomes.limit(0)).count() == 0


def test_streams_hold_what_is_incomplete(spark):
    from exemplar.streaming import drained, gather_examples, in_order

    parts = [spark.createDataFrame(rows, "k string, v string") for rows in ([("a", "1"), ("b", "1"), ("a", "2")], [("a", "3"), ("a", "4")], [("b", "2"), ("a", "5"), ("a", "6"), ("a", "7")])]
    got = drained(gather_examples(in_order(parts, "held"), "k", "v"), "append").collect()
    assert sorted((r.k, sorted(r.examples)) for r in got) == [("a", ["1", "2", "3"]), ("a", ["4", "5", "6"])]


def test_leader_and_complete_linkage_on_chains(spark, monkeypatch):
    import random

    from exemplar.operators import patterns

    rng, n = random.Random(4), 24
    count = {i: rng.randint(1, 9) for i in range(n)} | {100: 9, 101: 5, 102: 2}
    pairs = {(i, j): rng.random() / 3 for i in range(n) for j in range(i + 1, n) if rng.random() < 0.25} | {(100, 101): 0.1, (101, 102): 0.2}
    sigs = spark.createDataFrame(list(count.items()), "sig_hash long, n_values long")
    near = spark.createDataFrame([(a, b, d) for (a, b), d in pairs.items()], "a long, b long, distance double")
    monkeypatch.setattr(patterns, "near_signatures", lambda *_: near)
    got = lambda how: {r.sig_hash: r.cluster_id for r in patterns.cluster_patterns(sigs, linkage=how).collect()}
    lead = {}
    for a in sorted(count, key=lambda i: (-count[i], i)):
        lead[a] = next((b for b in lead if lead[b] == b and (min(a, b), max(a, b)) in pairs), a)
    assert got("leader") == lead and lead[102] == 102
    groups = [{i} for i in count]
    far = lambda x, y: max(pairs.get((min(a, b), max(a, b)), 1.0) for a in x for b in y)
    while True:
        d, x, y = min(((far(x, y), x, y) for k, x in enumerate(groups) for y in groups[:k]), key=lambda t: (t[0], min(min(t[1]), min(t[2]))))
        if d == 1.0:
            break
        groups = [g for g in groups if g not in (x, y)] + [x | y]
    assert got("complete") == {i: min(g) for g in groups for i in g}


def test_many_tables_are_written_by_several_plans(spark, monkeypatch):
    from exemplar import storage

    plans = []
    union = DataFrame.unionByName
    monkeypatch.setattr(DataFrame, "unionByName", lambda a, b: plans.append(1) or union(a, b))
    out = storage.materialize_all((spark.range(i, i + 2).selectExpr("id", f"'{i}' as name") for i in range(9)), at_once=3)
    assert len(plans) == 6  # three plans of three tables, none of all nine
    assert sorted((r.id, r.name) for r in out.collect()) == sorted((i + k, str(i)) for i in range(9) for k in (0, 1))
    with pytest.raises(ValueError):
        storage.materialize_all([])


def test_tasks_and_results_have_no_plan_of_all_tables(spark):
    """The largest plan that the driver held was the union over all tables, and the one over all native functions."""
    from exemplar.plans.tasks import task_examples

    ex = task_examples(spark, SF)
    assert str(ex._jdf.queryExecution().logical()).count("parquet") <= 1
    assert ex.select("task_id").distinct().count() == 239
    one = ex.where("task_id = 'head_date_iso'")
    calls = spark.createDataFrame([("head_date_iso", f) for f in ("date", "words", "number", "url", "email", "name")], "task_id string, fn_id string")
    got = Engine(spark).invoke(one, calls)
    assert str(got._jdf.queryExecution().logical()).count("Union") == 0
    assert {r.fn_id for r in got.collect()} >= {"date", "words"}


def test_native_functions_take_odd_values(spark):
    """Numbers of more than 64 bits and names that come twice, each an error to Spark."""
    from exemplar.functions.catalog import opened

    top = str(2**64 - 1)
    values = [("number", top, "number.oct"), ("number", str(2**64), "number.oct"), ("number", "1" * 30, "number.b36"), ("number", "f" * 17, "number.from_hex"), ("number", "0" * 30 + "ff", "number.from_hex"), ("colour", f"rgb({10**20}, 1, 2)", "colour.hex")]
    values += [("json", '{"a": 1, "b": 3, "a": 2}', "json.a"), ("json", '{"a": {"b": 1}, "a.b": 2}', "json.a.b"), ("json", '{"a": {"b": {"c": 1}}}', "json.a.b.c"), ("json", None, "json.a"), ("json", "x", "json.a")]
    df = spark.createDataFrame(values, "fn string, v string, path string")
    got = {(r.v, r.path): r.x for f in ("number", "colour", "json") for r in df.where(F.col("fn") == f).select("v", "path", F.try_element_at(opened(f, F.col("v")), F.col("path")).alias("x")).collect()}
    assert [got[v, p] for _, v, p in values] == ["1" + "7" * 21, None, None, None, "255", None, "1", "1", "1", None, None]


def test_search_reads_tables_that_were_written(spark):
    """The plan of the search holds no ranking, runs or mappings: one plan of all is too large for a small driver."""
    maps = spark.createDataFrame([("m", "red", "warm"), ("m", "blue", "cold")], "map_id string, lhs string, rhs string")
    rows = [("t", i, x, y, "train" if i < 2 else "test") for i, (x, y) in enumerate([("red", "warm"), ("blue", "cold"), ("red", "warm")])]
    out = Engine(spark, mappings=maps).solve(spark.createDataFrame(rows, "task_id string, row_idx int, input string, output string, split string"))
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Window" not in plan and "LogicalRDD" not in plan and len(plan) < 10_000
    assert [r.solved for r in out.where("l2_rank = 1").collect()] == [True]


def test_run_all_runs_the_whole_catalogue(spark):
    """Conversions and functions of code have no arguments in the index of native functions, and are run all the same."""
    code = spark.createDataFrame([("r", "v.py", "MIT License", "def vow(text):\n    return {'n': sum(c in 'aeiou' for c in text)}\n\n\ndef main():\n    return vow('two words')\n")], "repo_id string, path string, license string, source string")
    e = Engine(spark).register("code", code)
    rows = [("cm", i, x, y, "train" if i < 3 else "test") for i, (x, y) in enumerate([("1", "2.54"), ("10", "25.40"), ("100", "254.00"), ("7", "17.78")])]
    ex = spark.createDataFrame(rows, "task_id string, row_idx int, input string, output string, split string")
    asked = {r.fn_id for r in e.rank(ex, 5, ("none",)).collect()}
    assert asked == {r.fn_id for r in e.catalog().collect()} and "convert_in_cm" in asked and any(f.startswith("code:") for f in asked)
    assert [r.solved for r in e.solve(ex, rankers=("none",), system="run_all").where("array_contains(functions, 'convert_in_cm')").limit(1).collect()] == [True]


def test_all_programs_are_ranked_by_description_length(spark, monkeypatch):
    from exemplar import queries

    e = Engine(spark)
    pairs = [("2", "2000.00"), ("3", "3000.00"), ("7", "7000.00"), ("5", "5000.00")]  # many units are a thousand of another
    ex = spark.createDataFrame([("t", i, x, y, "train" if i < 3 else "test") for i, (x, y) in enumerate(pairs)], "task_id string, row_idx int, input string, output string, split string")
    monkeypatch.setattr(queries, "engine", lambda *_, **__: e)
    monkeypatch.setattr(queries, "_examples", lambda *_: ex)
    got = queries.l2_description_length(spark, "").orderBy("rank").collect()
    every = {r.program: r.bits for r in e.solve(ex, keep=None).collect()}
    assert len(every) > 5 and {r.program: r.bits for r in got} == every and got[0].bits == min(every.values())


def test_reshape_ends_without_the_clock(spark, monkeypatch):
    """Tables that cannot lead to the wanted column are left out, so hopeless tasks end; queries set no limit of their own."""
    import time

    from exemplar import queries

    began = time.perf_counter()
    hopeless = [("ab-12 c, d/e", "zq"), ("xy-34 f, g/h", "k3"), ("uv-56 i, j/k", "pp")]
    far = [("a b-c d, e", "ecbad-bca,e"), ("f g-h i, j", "jhgfi-ghf,j"), ("k l-m n, o", "omlkn-lmk,o")]
    assert not baselines.reshape(hopeless, hopeless[:1]) and not baselines.reshape([(x, y + y + y) for x, y in far], far[:1])
    assert baselines.reshape([("a-b c", "cb"), ("d-e f", "fe"), ("g-h i", "ih")], [("j-k l", "lk")])
    assert time.perf_counter() - began < 20
    asked = []
    monkeypatch.setattr(queries.baselines, "run", lambda ex, name, **options: asked.append((name, options)))
    queries._system("reshape")(spark, "", spark.range(1))
    assert asked == [("reshape", {})]
