"""Every query with SQL must give the rows that the SQL gives."""

import datetime
import decimal
import glob

import duckdb
import pytest

import exemplar.queries  # noqa: F401
from exemplar.registry import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    if isinstance(v, decimal.Decimal):
        return round(float(v), 6)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v


def rows(names, got):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(repr([plain(r[i]) for i in order]) for r in got)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    c.execute("set timezone = 'UTC'")
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {p.split('/')[-1].split('.')[0]} as select * from '{p}'")
    return c


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    want = duck.execute(ORACLES[name])
    names = [d[0] for d in want.description]
    assert sorted(df.columns) == sorted(names)
    assert rows(df.columns, df.collect()) == rows(names, want.fetchall())


def written(tmp_path, name, table):
    """A folder with one small table."""
    table.to_parquet(tmp_path / f"{name}.parquet")
    return str(tmp_path)


def against_sql(spark, folder, name):
    c = duckdb.connect()
    for p in glob.glob(f"{folder}/*.parquet"):
        c.execute(f"create view {p.split('/')[-1].split('.')[0]} as select * from '{p}'")
    df, want = QUERIES[name](spark, folder), c.execute(ORACLES[name])
    names = [d[0] for d in want.description]
    got = rows(df.columns, df.collect())
    assert got == rows(names, want.fetchall())
    return got


def test_bands_of_many_rows(spark, tmp_path):
    """60,000 rows of one type have 3.6 billion pairs; keys twice, and nulls, which meet nothing."""
    import pandas as pd

    n = 60_000
    part = pd.DataFrame({"p_partkey": range(n), "p_type": "A", "p_size": pd.array([7] * n, "Int32")})
    folder = written(tmp_path, "part", part)
    began = datetime.datetime.now()
    df = QUERIES["join_range_band"](spark, folder)
    assert df.selectExpr("count(*)", "min(n)", "max(n)").first()[:] == (n, n, n)
    assert (datetime.datetime.now() - began).total_seconds() < 20


def test_bands_of_odd_rows(spark, tmp_path):
    import pandas as pd

    part = pd.DataFrame({"p_partkey": pd.array([1, 1, 2, 3, 4, None, 6], "Int64"), "p_type": ["A", "A", "A", "B", None, "A", "A"], "p_size": pd.array([1, 2, 3, 2, 2, 2, None], "Int32")})
    assert len(against_sql(spark, written(tmp_path, "part", part), "join_range_band")) == 4


def test_percentiles_of_many_rows(spark, tmp_path):
    """Uneven values, repeated ones, a group of nulls and a null group, more rows than the sketch was exact for."""
    import numpy as np
    import pandas as pd

    r = np.random.default_rng(3)
    key = np.concatenate([np.arange(1_500_000), (2.0 ** r.uniform(0, 62, 100_000)).astype("int64"), np.full(50_000, 7)])
    orders = pd.DataFrame({"o_orderkey": pd.array(key, "Int64"), "o_orderpriority": pd.array(r.choice(["a", "b"], len(key)), "string")})
    odd = pd.DataFrame({"o_orderkey": pd.array([None, None, 5, 2**62, -(2**62)], "Int64"), "o_orderpriority": pd.array(["empty", "empty", None, None, None], "string")})
    assert len(against_sql(spark, written(tmp_path, "orders", pd.concat([orders, odd])), "agg_approx_percentile")) == 4


@pytest.mark.parametrize("days", [3, 800])
def test_shifted_times_over_midnight(spark, tmp_path, days):
    """Hours of the first day alone leave open whether its date is fixed."""
    import pandas as pd

    at = pd.date_range("2023-01-01", periods=days * 24, freq="h")
    folder = written(tmp_path, "events", pd.DataFrame({"event_id": range(len(at)), "ts": at.astype("datetime64[us]")}))
    names = "nation region part customer supplier orders labels".split()
    for n in names:
        (tmp_path / f"{n}.parquet").symlink_to(f"{SF}/{n}.parquet")
    assert len(against_sql(spark, folder, "fig14_time_program")) == days * 24


def test_candidates_are_of_members_that_were_called(spark, tmp_path):
    import pandas as pd

    folder = written(tmp_path, "events", pd.DataFrame({"event_id": pd.array([0, 14, 26, None], "Int64")}))
    assert len(against_sql(spark, folder, "candidate_inverses")) == 1  # seconds added and the seconds between


def test_entropy_follows_its_table(spark, tmp_path):
    import pandas as pd

    folder = written(tmp_path, "events", pd.DataFrame({"event_id": pd.array([1, 2, 2, 31, 40, None], "Int64")}))
    assert "3" in against_sql(spark, folder, "entropy_example3")[0]


def test_code_comes_from_orders(spark, duck):
    got = {q: QUERIES[q](spark, SF).collect() for q in ("constant_propagation", "constant_lifting", "extract_functions", "entry_points", "invocable_functions", "dynamic_trace", "function_example_index", "index_coverage")}
    import zlib

    years = duck.execute("select o_orderpriority, strftime(o_orderdate, '%Y'), strftime(min(o_orderdate), '%Y-%m-%d'), strftime(max(o_orderdate), '%Y-%m-%d'), count(*), regexp_replace(o_orderpriority, '[^A-Za-z ]', '', 'g') from orders group by 1, 2").fetchall()
    entries = {(p, f"sales_{zlib.crc32(p.encode())}_{y}.py", k, e) for p, y, *_ in years for k, e in (("main", ("main",)), ("static0", ("last",)), ("method0", ("Sales", "share")))}
    entries |= {(p, f"test_sales_{zlib.crc32(p.encode())}_{y}.py", "unittest", ("test_days",)) for p, y, *_ in years}
    assert {(r.repo_id, r.path, r.kind, tuple(r.entry)) for r in got["entry_points"]} == entries
    static = {(p, f"sales_{zlib.crc32(p.encode())}_{y}.py", fn, (x,)) for p, y, a, b, *_ in years for fn, x in (("leap", a), ("label", b))}
    static |= {(p, f"test_sales_{zlib.crc32(p.encode())}_{y}.py", "check", (x,)) for p, y, a, b, *_ in years for x in (a, b)}
    got_static = {(r.repo_id, r.path, r.fn, tuple(r.args)) for r in got["constant_propagation"]}
    assert static <= got_static
    seen = {(r.fn, tuple(r.args)) for r in got["dynamic_trace"]}
    assert {("leap", (a,)) for _, _, a, *_ in years} | {("label", (str(n),)) for *_, n, _ in years} | {("check", (b,)) for _, _, _, b, *_ in years} <= seen
    assert seen <= {(r.fn, tuple(r.args)) for r in got["function_example_index"]}
    assert {tuple(r.args)[0] for r in got["constant_lifting"]} >= {a for _, _, a, *_ in years} | {f" {x}" for *_, x in years}
    assert len(got["extract_functions"]) == 8 * len(years) and got["index_coverage"][0].n_functions == 8 * len(years)
    assert {r.fn for r in got["invocable_functions"] if r.origin == "code"} == {"leap", "label", "check"}
    ids = [r.fn_id for r in got["invocable_functions"]]
    assert len(ids) == len(set(ids)) and len({r.repo_id for r in got["invocable_functions"]}) > 1


def test_mappings_of_every_column(spark, tmp_path):
    """Columns that no list had picked, keys that come twice, and nulls."""
    import pandas as pd

    part = pd.DataFrame({"p_partkey": pd.array([1, 1, 2, None], "Int64"), "p_name": ["a", "a", "b", None], "p_brand": ["x", "y", "x", "y"], "p_type": "t", "p_size": pd.array([5, 5, 6, 5], "Int32"), "p_retailprice": [1.5, 1.5, 2.0, None]})
    folder = written(tmp_path, "part", part)
    for n in "nation region customer supplier".split():
        (tmp_path / f"{n}.parquet").symlink_to(f"{SF}/{n}.parquet")
    got = "".join(against_sql(spark, folder, "mapping_mine"))
    assert all(f"'{m}'" in got for m in ("part.p_partkey->p_name", "part.p_size->p_type", "geo.n_nationkey->r_regionkey", "supplier.s_suppkey->s_acctbal")) and "part.p_partkey->p_brand" not in got
