"""Parameters of functions: values that inverse members give, and values that are few enough to try all of them."""

from __future__ import annotations

from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


class Member(NamedTuple):
    """A member of a class: called on an object with one parameter, it gives a result; all three by their types."""

    owner: str
    name: str
    parameter: str
    result: str
    call: Callable[[Column, Column], Column]


def _seconds(t: Column) -> Column:
    return F.unix_timestamp(t)


#: Members of objects that may undo one another: of a time, a day, a number and a text. Types are the class or a number.
MEMBERS = (
    Member("time", "add_seconds", "seconds", "time", lambda t, n: F.timestamp_seconds(_seconds(t) + n)),
    Member("time", "seconds_between", "time", "seconds", lambda a, b: _seconds(b) - _seconds(a)),
    Member("time", "hours_between", "time", "seconds", lambda a, b: F.floor((_seconds(b) - _seconds(a)) / 3600) * 3600),
    Member("day", "add_days", "days", "day", lambda d, n: F.date_add(d, n.cast("int"))),
    Member("day", "days_between", "day", "days", lambda a, b: F.date_diff(b, a)),
    Member("day", "add_months", "months", "day", lambda d, n: F.add_months(d, n.cast("int"))),
    Member("day", "months_between", "day", "months", lambda a, b: F.floor(F.months_between(b, a))),
    Member("number", "add", "number", "number", lambda x, n: x + n),
    Member("number", "subtract_from", "number", "number", lambda a, b: b - a),
    Member("number", "multiply", "number", "number", lambda x, n: x * n),
    Member("number", "ratio", "number", "number", lambda a, b: F.when(a != 0, b / a)),
    Member("text", "append", "text", "text", lambda s, p: F.concat(s, p)),
    Member("text", "rest_after", "text", "text", lambda a, b: F.when(b.startswith(a), F.substring(b, F.length(a) + 1, F.length(b)))),
)


def member_catalog(spark: SparkSession) -> DataFrame:
    """``(class_name, fn, param_type, result_type)`` of the members."""
    return spark.createDataFrame([(m.owner, m.name, m.parameter, m.result) for m in MEMBERS], "class_name string, fn string, param_type string, result_type string")


def candidate_inverses(catalog: DataFrame) -> DataFrame:
    """Pairs of members of a class such that the first takes the object of the class that is wanted and gives what the
    second takes as its parameter, and the second gives an object again: an equi-join on the class and the types."""
    inverse = catalog.select("class_name", F.col("fn").alias("inverse_fn"), F.col("param_type").alias("i_param"), F.col("result_type").alias("i_result"))
    forward = catalog.select("class_name", F.col("fn").alias("forward_fn"), "param_type", "result_type")
    met = forward.join(inverse, (forward.class_name == inverse.class_name) & (F.col("i_result") == F.col("param_type")) & (F.col("i_param") == F.col("result_type"))).drop(inverse.class_name)
    return met.where((F.col("result_type") == F.col("class_name")) & (F.col("forward_fn") != F.col("inverse_fn"))).select("class_name", "forward_fn", "inverse_fn", "param_type")


def learn_inverses(objects: dict[str, DataFrame], candidates: DataFrame) -> DataFrame:
    """``inverse_pairs``: for each candidate pair, how many pairs of objects ``(o1, o2)`` were tested and for how many the
    inverse's result, handed to the forward member, led from the first object to the second.

    ``objects`` has a table of pairs for each class, any number of rows: one aggregation for each class with all its
    candidates, of which there are as many as the catalogue of members gives. Pairs with a null do not count.
    """
    by_name = {(m.owner, m.name): m for m in MEMBERS}
    out = None
    for r in candidates.collect():
        if r.class_name not in objects:
            continue
        forward, inverse = by_name[r.class_name, r.forward_fn], by_name[r.class_name, r.inverse_fn]
        o1, o2 = F.col("o1"), F.col("o2")
        held = F.coalesce(forward.call(o1, inverse.call(o1, o2)) == o2, F.lit(False))
        counts = objects[r.class_name].where("o1 is not null and o2 is not null").agg(F.count("*").alias("n_tested"), F.count_if(held).alias("n_held"))
        one = counts.select(F.lit(r.class_name).alias("class_name"), F.lit(r.forward_fn).alias("forward_fn"), F.lit(r.inverse_fn).alias("inverse_fn"), F.lit(r.param_type).alias("param_type"), "n_tested", "n_held")
        out = one if out is None else out.unionByName(one)
    return out


def infer_parameter(pairs: DataFrame, owner: str, inverse_fn: str) -> DataFrame:
    """``(task_id, parameter, constant)`` for examples ``(task_id, o1, o2)``: what the inverse member gives, and whether it
    is the same for all examples of a task, so that the forward member can be called with it."""
    inverse = next(m for m in MEMBERS if (m.owner, m.name) == (owner, inverse_fn))
    return pairs.groupBy("task_id").agg(F.max(inverse.call(F.col("o1"), F.col("o2"))).alias("parameter"), (F.count_distinct(inverse.call(F.col("o1"), F.col("o2"))) == 1).alias("constant"))


def learn_enum_params(index: DataFrame, max_card: int = 64) -> DataFrame:
    """``(fn_id, param_pos, value, support)`` of positions with at most ``max_card`` values in ``index(fn_id, param_pos,
    value)``; values are counted before positions, so the second aggregation sees each value once."""
    counts = index.groupBy("fn_id", "param_pos", "value").agg(F.count("*").alias("support"))
    few = counts.groupBy("fn_id", "param_pos").agg(F.count("*").alias("n")).where(F.col("n") <= max_card).select("fn_id", "param_pos")
    return counts.join(few, ["fn_id", "param_pos"], "left_semi")


def invoke_enum(rows: DataFrame, call: Callable[[Column, Column], Column], parameters: DataFrame) -> DataFrame:
    """``rows(.., input)`` with ``value`` (the parameter) and ``result`` for every memorised parameter: all are tried.

    The number of parameters is bounded by the learning of them, so they are broadcast.
    """
    return rows.join(F.broadcast(parameters.select("value"))).withColumn("result", call(F.col("input"), F.col("value")))
