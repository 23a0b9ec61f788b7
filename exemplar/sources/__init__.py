"""Sources of code: files in any store that Spark reads, and a data source over the shipped corpus."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition

from exemplar.operators.codeindex import SNIPPETS

SCHEMA = "repo_id string, path string, license string, source string"


def read_sources(spark: SparkSession, folder: str) -> DataFrame:
    """Source files under ``folder/<repository>/<file>`` as rows of ``SCHEMA``, each file whole, read by Spark's own
    reader. The licence is what a file named LICENSE of the repository says, or null."""
    files = spark.read.text(folder, wholetext=True, recursiveFileLookup=True).select(F.col("value").alias("source"), F.input_file_name().alias("at"))
    parts = F.split("at", "/")
    files = files.select(F.element_at(parts, -2).alias("repo_id"), F.element_at(parts, -1).alias("path"), "source")
    terms = files.where("path = 'LICENSE'").groupBy("repo_id").agg(F.min("source").alias("license"))
    return files.where("path like '%.py'").join(terms, "repo_id", "left").select("repo_id", "path", "license", "source")


class _Repository(InputPartition):
    def __init__(self, repo_id: str):
        self.repo_id = repo_id


class _CodeReader(DataSourceReader):
    def __init__(self):
        self.repo: str | None = None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802
        """A filter on the repository leaves out partitions; all others are Spark's."""
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("repo_id",):
                self.repo = f.value
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        return [_Repository(r) for r in sorted({s[0] for s in SNIPPETS}) if self.repo in (None, r)]

    def read(self, partition: _Repository) -> Iterator[tuple]:
        yield from (s for s in SNIPPETS if s[0] == partition.repo_id)


class CodeSource(DataSource):
    """``spark.read.format("exemplar_code")``: the shipped files, a partition for each repository."""

    @classmethod
    def name(cls) -> str:
        return "exemplar_code"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _CodeReader()


def register_sources(spark: SparkSession) -> None:
    """Make the data source known to a session, with its filters."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(CodeSource)
