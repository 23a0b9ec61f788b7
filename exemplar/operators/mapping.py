"""Mapping relationships: mined from column pairs, found by Bloom filters, used backwards."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from exemplar.storage import materialize

#: Hashes of a value, and bits of a filter for each of its values; a bitmap of Spark has 32,768 bits.
HASHES, PER_VALUE, BITMAP = 4, 16, 32768


def mine_mappings(df: DataFrame, name: str, columns: list[str], min_support: int = 2, max_rhs_per_lhs: int = 1) -> DataFrame:
    """``(map_id, lhs, rhs, support)`` of the column pairs in which each left value has at most ``max_rhs_per_lhs`` right
    values, and some left value is in ``min_support`` rows. Nulls pair with nothing; repeated rows add to the support.

    All pairs are counted in one pass over the table, unpivoted into rows and combined before the shuffle.
    """
    pairs = [(a, b) for a in columns for b in columns if a != b]
    rows = F.array(*[F.struct(F.lit(f"{name}.{a}->{b}").alias("map_id"), F.col(a).cast("string").alias("lhs"), F.col(b).cast("string").alias("rhs")) for a, b in pairs])
    counts = df.select(F.explode(rows).alias("r")).select("r.*").where("lhs is not null and rhs is not null").groupBy("map_id", "lhs", "rhs").agg(F.count("*").alias("support"))
    per = counts.groupBy("map_id", "lhs").agg(F.count("*").alias("images"), F.sum("support").alias("rows"))
    good = per.groupBy("map_id").agg(F.max("images").alias("m"), F.max("rows").alias("most")).where((F.col("m") <= max_rhs_per_lhs) & (F.col("most") >= min_support)).select("map_id")
    return counts.join(good, "map_id", "left_semi")


def _size(values: Column) -> Column:
    """Bits of a filter: a power of two of at least ``PER_VALUE`` for each value and a whole bitmap."""
    return F.greatest(F.lit(BITMAP), F.pow(F.lit(2.0), F.ceil(F.log2(values * PER_VALUE)))).cast("long")


def _places(value: Column, size: Column) -> Column:
    return F.array(*[F.pmod(F.xxhash64(F.lit(i), value), size) for i in range(HASHES)])


def build_blooms(mappings: DataFrame) -> DataFrame:
    """``(map_id, size, bucket, bitmap)``: a filter over the right sides of each mapping, as large as its values ask for,
    built by bitmap aggregation in pieces of one bitmap each."""
    right = mappings.select("map_id", "rhs").distinct()
    sized = right.groupBy("map_id").agg(_size(F.count("*")).alias("size"))
    bits = right.join(sized, "map_id").select("map_id", "size", F.explode(_places(F.col("rhs"), F.col("size"))).alias("place")).distinct()
    return bits.groupBy("map_id", "size", F.floor(F.col("place") / BITMAP).alias("bucket")).agg(F.bitmap_construct_agg(F.col("place") % BITMAP).alias("bitmap"))


def maybe_held(outputs: DataFrame, blooms: DataFrame) -> DataFrame:
    """``(task_id, map_id)`` where the filter of a mapping has all outputs; some may not be held after all."""
    wanted = outputs.select("task_id", "output").where("output is not null").distinct()
    sizes = blooms.select("size").distinct()  # powers of two: a few dozen at most
    bits = wanted.join(F.broadcast(sizes)).select("task_id", "output", "size", F.explode(F.array_distinct(_places(F.col("output"), F.col("size")))).alias("place"))
    bits = bits.select("task_id", "size", F.floor(F.col("place") / BITMAP).alias("bucket"), (F.col("place") % BITMAP).cast("int").alias("bit"), "output", "place")
    asked = bits.groupBy("task_id", "size", "bucket").agg(F.collect_set("bit").alias("asked"))
    need = bits.groupBy("task_id", "size").agg(F.count_distinct("bucket").alias("buckets"))
    byte = lambda b: F.conv(F.hex(F.substring("bitmap", F.floor(b / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    has = F.forall("asked", lambda b: F.call_function("shiftright", byte(b), (b % 8).cast("int")).bitwiseAND(F.lit(1)) == 1)
    met = asked.join(blooms, ["size", "bucket"]).where(has).groupBy("task_id", "map_id", "size").agg(F.count("*").alias("got"))
    return met.join(need, ["task_id", "size"]).where("got = buckets").select("task_id", "map_id")


def probe_mappings(outputs: DataFrame, blooms: DataFrame, mappings: DataFrame) -> DataFrame:
    """``(task_id, map_id)`` where the mapping's right side holds all outputs: the filter first, then exactly.

    Null outputs are left out; a task without outputs has no mapping.
    """
    wanted = outputs.select("task_id", "output").where("output is not null").distinct()
    maybe = maybe_held(outputs, blooms)
    found = maybe.join(wanted, "task_id").join(mappings.select("map_id", F.col("rhs").alias("output")).distinct(), ["map_id", "output"])
    need = wanted.groupBy("task_id").agg(F.count("*").alias("need"))
    return found.groupBy("task_id", "map_id").agg(F.count("*").alias("got")).join(need, "task_id").where("got = need").select("task_id", "map_id")


def relevant_pairs(texts: DataFrame, mappings: DataFrame, blooms: DataFrame) -> DataFrame:
    """``(task_id, map_id, lhs, rhs)``: the pairs that can matter to a task ``texts(task_id, row_idx, before, after)``.

    ``before`` and ``after`` are arrays of strings of a row: the intermediate values and the stretches of the output. A
    pair matters if its left side is a value and its right side a stretch of the same row, and a mapping only if all rows
    of the task have a stretch that its filter holds, so a mapping of any size sends a task a few pairs.
    """
    after = texts.select("task_id", "row_idx", F.explode("after").alias("rhs")).distinct()
    before = texts.select("task_id", "row_idx", F.explode("before").alias("lhs")).distinct()
    singles = after.select(F.concat_ws("\x1f", "task_id", "row_idx", "rhs").alias("task_id"), F.col("rhs").alias("output"), F.col("task_id").alias("task"), "row_idx")
    held = maybe_held(singles, blooms).join(singles.select("task_id", F.col("output").alias("rhs"), "task", "row_idx"), "task_id").select(F.col("task").alias("task_id"), "row_idx", "rhs", "map_id")
    held = materialize(held, "held")
    rows = texts.groupBy("task_id").agg(F.count_distinct("row_idx").alias("n"))
    whole = held.groupBy("task_id", "map_id").agg(F.count_distinct("row_idx").alias("m")).join(rows, "task_id").where("m = n").select("task_id", "map_id")
    met = held.join(whole, ["task_id", "map_id"], "left_semi").join(mappings.select("map_id", "lhs", "rhs"), ["map_id", "rhs"])
    return met.join(before, ["task_id", "row_idx", "lhs"], "left_semi").select("task_id", "map_id", "lhs", "rhs").distinct()


def bloom_false_positive_rate(n_values: int, hashes: int = HASHES, bits: int = 1 << 20) -> float:
    return (1 - (1 - 1 / bits) ** (hashes * n_values)) ** hashes


def false_positive_report(blooms: DataFrame, mappings: DataFrame, strangers: DataFrame) -> DataFrame:
    """``(map_id, n_values, expected, measured)``: the share of ``strangers(value)``, none of them on a right side, that a
    filter takes in, beside what its size and number of hashes let expect."""
    asked = strangers.select(F.col("value").alias("task_id"), F.col("value").alias("output")).distinct()
    n = asked.agg(F.count("*").alias("n"))
    hit = maybe_held(asked, blooms).groupBy("map_id").agg(F.count("*").alias("hits"))
    sizes = mappings.groupBy("map_id").agg(F.count_distinct("rhs").alias("n_values")).join(blooms.groupBy("map_id").agg(F.max("size").alias("size")), "map_id")
    expected = F.pow(1 - F.pow(1 - 1 / F.col("size"), F.lit(HASHES) * F.col("n_values")), F.lit(float(HASHES)))
    return sizes.join(hit, "map_id", "left").join(F.broadcast(n)).select("map_id", "n_values", expected.alias("expected"), (F.coalesce("hits", F.lit(0)) / F.col("n")).alias("measured"))


def inverse_tasks(outputs: DataFrame, mappings: DataFrame) -> DataFrame:
    """``(task_id, row_idx, map_id, output)``: outputs replaced by their pre-images."""
    return outputs.join(mappings.select("map_id", F.col("lhs").alias("before"), F.col("rhs").alias("output")), "output").select("task_id", "row_idx", "map_id", F.col("before").alias("output"))


def lookup_upper_bound(examples: DataFrame, mappings: DataFrame) -> DataFrame:
    """Tasks that some mapping holds all example pairs of, as a search engine's user would find them."""
    pairs = examples.select("task_id", F.col("input").alias("lhs"), F.col("output").alias("rhs")).distinct()
    hit = pairs.join(mappings.select("map_id", "lhs", "rhs").distinct(), ["lhs", "rhs"]).groupBy("task_id", "map_id").agg(F.count("*").alias("got"))
    need = pairs.groupBy("task_id").agg(F.count("*").alias("need"))
    return need.join(hit, "task_id", "left").groupBy("task_id").agg(F.coalesce(F.max(F.col("got") == F.col("need")), F.lit(False)).alias("solved"))


def service_upper_bound(examples: DataFrame, answers: DataFrame) -> DataFrame:
    """Tasks of which some service's answer has a member that equals all outputs, without any synthesis."""
    pairs = examples.select("task_id", "row_idx", "output")
    hit = answers.select("task_id", "fn_id", "row_idx", F.explode("env").alias("path", "output")).join(pairs, ["task_id", "row_idx", "output"])
    hit = hit.groupBy("task_id", "fn_id", "path").agg(F.count_distinct("row_idx").alias("got"))
    need = pairs.groupBy("task_id").agg(F.count_distinct("row_idx").alias("need"))
    return need.join(hit, "task_id", "left").groupBy("task_id").agg(F.coalesce(F.max(F.col("got") == F.col("need")), F.lit(False)).alias("solved"))
