import random

from pyspark.sql import functions as F

from exemplar.functions.pattern import align, pattern_distance, pattern_signature, punct_sequence, sequence_of
from exemplar.operators.synthesis import apply_program, learn_program, synthesize, synthesize_exhaustive
from exemplar.plans.program import Affine, Case, Concat, Const, Field, Lookup, Pad, Pick, Round, Strip, Sub, complexity, from_json, to_json


def learned(spark, pairs, rest, **k):
    df = spark.createDataFrame(pairs, "input string, output string")
    p = learn_program(df, **k)
    assert p is not None and from_json(to_json(p)) == p
    out = apply_program(spark.createDataFrame([(x, y) for x, y in pairs + rest], "input string, want string"), p, "input")
    bad = out.where(~F.col("output").eqNullSafe(F.col("want"))).collect()
    assert not bad, (to_json(p), bad)
    return p


def test_heterogeneous_dates(spark):
    learned(spark, [("Fri, 03 Apr 2015", "2015-04-03-Friday"), ("2001-07-09", "2001-07-09-Monday"), ("8/21/1998", "1998-08-21-Friday")], [("March 5, 2011", "2011-03-05-Saturday"), ("1999.12.31", "1999-12-31-Friday")])


def test_weekday_program_is_simple(spark):
    p = learned(spark, [("2015-04-03", "Fri"), ("2001-07-09", "Mon"), ("1998-08-20", "Thu")], [("2011-03-05", "Sat")])
    assert complexity(p) == 1
    assert complexity(Sub(Field("date.weekday"), 0, 3)) == 2
    assert complexity(Concat((Sub(Field("date.weekday"), 0, 1), Sub(Field("date.weekday"), 1, 1), Sub(Field("date.month_name"), 2, 1)))) == 5


def test_other_families(spark):
    learned(spark, [("1-URGENT", "urgent (1)"), ("2-HIGH", "high (2)"), ("5-LOW", "low (5)")], [("3-MEDIUM", "medium (3)")])
    learned(spark, [("10", "25.40"), ("3", "7.62"), ("47", "119.38")], [("8", "20.32")])
    learned(spark, [("50", "10.00"), ("212", "100.00"), ("32", "0.00")], [("99", "37.22")])
    learned(spark, [("2020-12-31 23:10:00", "2021-01-01 02:10:00"), ("2020-05-06 07:08:09", "2020-05-06 10:08:09"), ("2020-02-28 22:00:00", "2020-02-29 01:00:00")], [("2021-02-28 21:30:00", "2021-03-01 00:30:00")])
    learned(spark, [("August 20, 2015, 21:11", "August 21, 2015, 00:11"), ("May 31, 2014, 22:30", "June 01, 2014, 01:30"), ("July 04, 2015, 10:05", "July 04, 2015, 13:05")], [("December 31, 1999, 23:59", "January 01, 2000, 02:59")])
    learned(spark, [("2015-01-31", "2015-02-28"), ("2014-05-05", "2014-06-05"), ("2012-01-30", "2012-02-29")], [("2013-12-31", "2014-01-31")])
    regions = {"A": "east", "B": "west", "C": "east"}
    learned(spark, [("x A", "east"), ("y B", "west"), ("zz C", "east")], [("q B", "west")], mappings={"area": regions})


def test_greedy_finds_what_exhaustive_search_finds(spark):
    cases = [[("ab-cd", "cd ab"), ("ef-gh", "gh ef")], [("a b", "a/b"), ("cc d", "cc/d")], [("k1", "1"), ("zz22", "22")]]
    for pairs in cases:
        envs = [{"$in": x} for x, _ in pairs]
        outputs = [y for _, y in pairs]
        assert bool(synthesize(envs, outputs, functions=False)) >= bool(synthesize_exhaustive(envs, outputs))


def test_programs_agree_in_both_evaluators(spark):
    rng = random.Random(12)
    letters = "aB9 -./,é#0"
    values = ["Dr. Ann Carter", "a-b c", "", None, "2015-04-03", "10000000", "-0.5", "12345678901234.9999995", "1e3", " 7", "0.0000005", "-99999.995", "NaN", "1_0"]
    values += ["".join(rng.choice(letters) for _ in range(rng.randint(1, 14))) for _ in range(60)]
    f = Field("$in")
    programs = [Concat((f, Const("!"))), Affine(f, "0.0009765625", "0", 2), Affine(f, "-1.8", "32.5", 1), Affine(f, "1000", "-0.000001", 0), Affine(f, "0.5555555556", "-17.7777777778", 2), Round(f, 0), Round(f, 3)]
    for _ in range(60):
        src = rng.choice([f, Pick(f, rng.choice(" -./,"), rng.choice([1, 2, -1, -2])), Sub(f, rng.randint(-5, 5), rng.choice([None, 1, 3]))])
        programs.append(rng.choice([src, Case(src, rng.choice(["upper", "lower", "title"])), Strip(src, rng.choice(list(Strip.CLASSES))), Pad(src, rng.randint(1, 9), rng.choice("0 *")), Lookup(src, "m", (("a", "x"), ("9", "y"))), Concat((src, Const("-"), f))]))
    for p in programs:
        df = apply_program(spark.createDataFrame([(v,) for v in values], "input string"), p, "input").collect()
        for d in df:
            want = None if d.input is None else p.value({"$in": d.input})
            assert d.output == want, (to_json(p), d.input, d.output, want)


def test_distance_anchors(spark):
    s = sequence_of
    assert abs(align(s("March 30, 1998"), s("March 3, 1998")) - align(s("March 3, 1998"), s("March 30, 1998"))) < 1e-12
    assert abs(align(s("May 5, 2015"), s("August 17, 2015")) - (0.5 + 0.5) / 6) < 1e-9
    assert abs(align(s("B/"), s("-B")) - 2 / 3) < 1e-9 and abs(align(s("a-"), s(" a9")) - 5 / 6) < 1e-9
    values = ["May 5, 2015", "2015/05/16", "a-", " a9", "", "x", "(206) 555", "ü1"]
    df = spark.createDataFrame([(a, b) for a in values for b in values], "a string, b string").select("a", "b", pattern_distance(pattern_signature(F.col("a")), pattern_signature(F.col("b"))).alias("d"))
    for r in df.collect():
        assert abs(r.d - align(s(r.a), s(r.b))) < 1e-9 and align(s(r.a), s(r.b)) <= min(align(s(r.a), s(r.b), "min_sum"), align(s(r.a), s(r.b), "no_gap")) + 1e-9
    assert spark.range(1).select(F.size(punct_sequence(F.lit("May 5, 2015"))).alias("n")).first().n == 6
