"""Services behind URLs: which are services, which pieces of their URLs are parameters, and calling them."""

from __future__ import annotations

from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from exemplar.functions.catalog import open_json, open_xml


def classify_services(pages: DataFrame) -> DataFrame:
    """A page is a service if its URL carries parameters and its body is data, JSON or XML, and no document.

    Null URLs and bodies are neither parameterised nor data.
    """
    parameterised = F.coalesce(F.col("url").rlike("[?][^#]*="), F.lit(False))
    first = F.substring(F.trim("html"), 1, 1)
    xml = F.trim("html").rlike("^(?:<\\?xml|<(?!!DOCTYPE|html|HTML)[a-z])")
    data = F.coalesce(first.isin("{", "[") | xml, F.lit(False))
    return pages.select("page_id", parameterised.alias("parameterised"), data.alias("is_data"), (parameterised & data).alias("is_service"))


def _pieces() -> tuple[Column, Column]:
    """Host and pieces ``array<struct<name,value>>`` of a URL: those of the path without a name, those of the query with."""
    host = F.try_parse_url("url", F.lit("HOST"))
    path = F.filter(F.split(F.coalesce(F.try_parse_url("url", F.lit("PATH")), F.lit("")), "/"), lambda x: x != "")
    query = F.coalesce(F.try_parse_url("url", F.lit("QUERY")), F.lit(""))
    named = F.transform(F.filter(F.split(query, "&"), lambda x: x != ""), lambda x: F.struct(F.split_part(x, F.lit("="), F.lit(1)).alias("name"), F.split_part(x, F.lit("="), F.lit(2)).alias("value")))
    return host, F.concat(F.transform(path, lambda x: F.struct(F.lit("").alias("name"), x.alias("value"))), named)


def induce_url_templates(urls: DataFrame, min_urls: int = 3, varied: float = 0.5) -> DataFrame:
    """``(host, n_segments, url_template, params, n_urls)``: pieces that vary between the URLs of a host and length
    become parameters. Two aggregations, by host and length and by position; no URLs are compared in pairs."""
    host, pieces = _pieces()
    cut = urls.select(host.alias("host"), pieces.alias("pieces")).where("host is not null").withColumn("n_segments", F.size("pieces"))
    n = cut.groupBy("host", "n_segments").agg(F.count("*").alias("n_urls")).where(F.col("n_urls") >= min_urls)
    # Values are counted before positions, so a hot host's values are combined before they meet.
    values = cut.select("host", "n_segments", F.posexplode("pieces").alias("pos", "p")).groupBy("host", "n_segments", "pos", "p.name", "p.value").agg(F.count("*").alias("c"))
    each = values.groupBy("host", "n_segments", "pos").agg(F.count_distinct("value").alias("values"), F.min("value").alias("value"), F.min("name").alias("name"))
    both = each.join(n, ["host", "n_segments"])
    is_param = (F.col("values") > 1) & (F.col("values") >= F.lit(varied) * F.least("n_urls", F.lit(4)))
    piece = F.concat(F.when(F.col("name") != "", F.concat("name", F.lit("="))).otherwise(""), F.when(is_param, F.concat(F.lit("{p"), "pos", F.lit("}"))).otherwise(F.when(F.col("values") == 1, F.col("value")).otherwise("*")))
    out = both.groupBy("host", "n_segments").agg(F.max("n_urls").alias("n_urls"), F.array_sort(F.collect_list(F.struct("pos", piece.alias("piece"), is_param.alias("param")))).alias("parts"))
    return out.select("host", "n_segments", F.concat(F.lit("//"), "host", F.lit("/"), F.array_join(F.transform("parts", lambda x: x["piece"]), "/")).alias("url_template"), F.transform(F.filter("parts", lambda x: x["param"]), lambda x: x["pos"]).alias("params"), "n_urls")


def service_examples(templates: DataFrame, urls: DataFrame) -> DataFrame:
    """``example_index(fn_id, param_pos, value, provenance)``: the values seen at the parameters of each template."""
    host, pieces = _pieces()
    cut = urls.select(host.alias("host"), pieces.alias("pieces")).where("host is not null").withColumn("n_segments", F.size("pieces"))
    met = cut.join(templates.select("host", "n_segments", "url_template", F.explode("params").alias("param_pos")), ["host", "n_segments"])
    return met.select(F.col("url_template").alias("fn_id"), "param_pos", F.get("pieces", F.col("param_pos"))["value"].alias("value"), F.lit("url").alias("provenance")).distinct()


class Service(NamedTuple):
    """A service as a function: a name, a table ``(key, body)`` in place of the remote side, and how the value that a user
    has becomes the key that the service takes. Bodies are JSON or XML."""

    name: str
    table: DataFrame
    argument: Callable[[Column], Column] = lambda v: v
    kind: str = "json"

    @property
    def fn_id(self) -> str:
        return f"svc:{self.name}"


def body_members(kind: str, body: Column) -> Column:
    return open_json(body) if kind == "json" else open_xml(body)


def call_service(rows: DataFrame, service: Service, value: str = "input", out: str = "env") -> DataFrame:
    """``rows`` with the opened body of the service's answer, null where it has none.

    The table may be of any size: a left join on the key, which Spark broadcasts only below its size limit. A key with
    several bodies answers with the smallest; null values are not looked up.
    """
    answers = service.table.groupBy(F.col("key").alias("_service_key")).agg(F.min("body").alias("_body"))
    met = rows.withColumn("_key", service.argument(F.col(value))).join(answers, F.col("_key") == F.col("_service_key"), "left")
    members = body_members(service.kind, F.col("_body"))
    prefixed = F.map_from_entries(F.transform(F.filter(F.map_entries(members), lambda e: e["value"].isNotNull()), lambda e: F.struct(F.concat(F.lit(f"{service.fn_id}."), e["key"]).alias("key"), e["value"].alias("value"))))
    return met.withColumn(out, prefixed).drop("_key", "_service_key", "_body")
