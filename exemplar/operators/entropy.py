"""Outcome distributions of functions over representative values, and what they say about a function's arguments."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from exemplar.functions.catalog import FUNCTIONS, parse_date, time_attributes
from exemplar.operators.codeindex import call_functions

STRICT, PERMISSIVE, LOW = 0.05, 0.95, 0.1


def execute_matrix(reps: DataFrame, value: str = "value", functions: list[str] | None = None) -> DataFrame:
    """``(fn_id, attr, value, outcome, status)``: every native function on every value, each attribute of its result; null
    and empty values have null outcomes. An empty table gives an empty result.

    All functions are one projection per value, unpivoted in place: the values are read once, nothing is joined.
    """

    def rows(name: str, members: dict[str, Column]) -> Column:
        return F.array(*[F.struct(F.lit(name).alias("fn_id"), F.lit(attr).alias("attr"), F.nullif(column, F.lit("")).alias("outcome")) for attr, column in members.items()])

    parts = []
    for name in functions or list(FUNCTIONS):
        if name == "date":  # parsed once for all members
            parts.append(F.get(F.transform(F.array(parse_date(F.col(value))), lambda t: rows("date", time_attributes(t))), F.lit(0)))
        else:
            parts.append(rows(name, FUNCTIONS[name](F.col(value))))
    out = reps.select(F.col(value).alias("value"), F.explode(F.flatten(F.array(*parts))).alias("r")).select("r.fn_id", "r.attr", "value", "r.outcome")
    return out.withColumn("status", F.when(F.col("outcome").isNull(), "null").otherwise("ok"))


def execute_code(reps: DataFrame, catalog: DataFrame, timeout: float = 10.0) -> DataFrame:
    """Outcomes of functions of code on every value: an exception and a time-out are outcomes like any other.

    The catalogue's functions meet every representative, whose number is bounded by the sampling of clusters; a
    function's calls are one batch in a box.
    """
    calls = reps.select("value").distinct().crossJoin(catalog.select("fn_id")).select("fn_id", F.col("value").alias("input"), "value")
    ran = call_functions(calls, catalog, timeout)
    ok = ran.where("status = 'ok'").select("fn_id", F.explode("env").alias("path", "outcome"), "value", "status")
    failed = ran.where("status <> 'ok'").select("fn_id", F.lit(None).cast("string").alias("path"), F.lit(None).cast("string").alias("outcome"), "value", "status")
    attr = F.coalesce(F.expr("substring(path, length(fn_id) + 2)"), F.lit("value"))
    return ok.unionByName(failed).select("fn_id", attr.alias("attr"), "value", "outcome", "status")


def execution_health(outcomes: DataFrame) -> DataFrame:
    """``(fn_id, calls, errors, timeouts, crashes)`` of outcomes by function and value."""
    calls = outcomes.select("fn_id", "value", "status").distinct()
    count = lambda s: F.count_if(F.col("status") == s)
    return calls.groupBy("fn_id").agg(F.count("*").alias("calls"), count("error").alias("errors"), count("timeout").alias("timeouts"), count("crash").alias("crashes"))


def outcome_entropy(outcomes: DataFrame) -> DataFrame:
    """``entropy_profile``: natural-log entropy of the outcomes, a failure counting as one, and it over the log of their
    number. Two aggregations: counts per outcome, combined before the shuffle, then sums per function."""
    counts = outcomes.groupBy("fn_id", "attr", "outcome").agg(F.count("*").alias("c"))
    total = counts.groupBy("fn_id", "attr").agg(
        F.sum("c").alias("n_inputs"),
        F.sum(F.when(F.col("outcome").isNotNull(), F.col("c")).otherwise(0)).alias("n_accepted"),
        F.count("*").alias("n_outcomes"),
        F.sum(F.col("c") * F.log("c")).alias("s"),
        F.max("c").alias("top"),
        F.max_by(F.coalesce("outcome", F.lit("\x00")), F.struct("c", F.coalesce("outcome", F.lit("\x00")))).alias("top_outcome"),
    )
    h = F.log("n_inputs") - F.col("s") / F.col("n_inputs")
    return total.select(
        "fn_id", "attr", "n_inputs", "n_accepted", (F.col("n_accepted") / F.col("n_inputs")).alias("accept_ratio"), "n_outcomes", F.greatest(h, F.lit(0.0)).alias("h"),
        F.when(F.col("n_outcomes") > 1, h / F.log("n_outcomes")).otherwise(0.0).alias("h_norm"), F.nullif("top_outcome", F.lit("\x00")).alias("top_outcome"), (F.col("top") / F.col("n_inputs")).alias("top_share"),
    )


def classify_regime(profile: DataFrame, h_norm_max: float = LOW) -> DataFrame:
    """none, strict, mid, default_low or default_high, from the accepted share and the normalised entropy."""
    r = F.col("accept_ratio")
    return profile.withColumn(
        "regime",
        F.when(F.col("n_accepted") == 0, "none").when(r <= STRICT, "strict").when(r < PERMISSIVE, "mid").when(F.col("h_norm") <= h_norm_max, "default_low").otherwise("default_high"),
    )


def infer_example_params(profile: DataFrame, outcomes: DataFrame) -> DataFrame:
    """Values that are arguments: what a strict function accepts, and what a permissive one answers unlike its default."""
    known = profile.where(F.col("regime").isin("strict", "default_low")).select("fn_id", "attr", "regime", "top_outcome")
    both = outcomes.where("outcome is not null").join(known, ["fn_id", "attr"])
    return both.where((F.col("regime") == "strict") | ~F.col("outcome").eqNullSafe(F.col("top_outcome"))).select("fn_id", "attr", "value", F.lit("entropy").alias("provenance")).distinct()


def regime_report(profile: DataFrame) -> DataFrame:
    return profile.groupBy("regime").agg(F.count("*").alias("n"))


def prune_unhealthy(catalog: DataFrame, max_crash: int = 0, max_timeout_ratio: float = 0.01) -> DataFrame:
    """Functions whose execution statistics show no crash and few time-outs."""
    return catalog.where((F.col("crashes") <= max_crash) & (F.col("timeouts") <= F.lit(max_timeout_ratio) * F.col("calls")))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
