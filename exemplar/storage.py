"""Tables written to the folder that all executors share, in place of local checkpoints."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Iterable
from functools import reduce
from itertools import islice
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def importable(spark: SparkSession) -> SparkSession:
    """Let the Python workers of this session import the package from where the driver has it."""
    root, env = str(Path(__file__).resolve().parents[1]), spark.sparkContext.environment
    if root not in (have := env.get("PYTHONPATH", "").split(os.pathsep)):
        env["PYTHONPATH"] = os.pathsep.join(x for x in [root, *have] if x)
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``. Where it is unset a session whose only executor is the driver itself, as in
    tests, gets a temporary folder; on a cluster that is an error, since executors do not share one."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not path:
        path = getattr(spark.sparkContext, "_exemplar_dir", None)
        if path is None:
            if not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            path = tempfile.mkdtemp(prefix="exemplar-")
            spark.sparkContext._exemplar_dir = path
    return path.rstrip("/")


def materialize(df: DataFrame, label: str = "table") -> DataFrame:
    """Cut the lineage: write ``df`` as Parquet in the shared folder and read it back with the same schema.

    The written table survives the loss of any executor. Its path is kept in ``_exemplar_path`` for :func:`release`.
    """
    spark = importable(df.sparkSession)
    path = f"{shared_dir(spark)}/exemplar-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._exemplar_path = path
    return out


def materialize_all(frames: Iterable[DataFrame], label: str = "table", at_once: int = 4) -> DataFrame:
    """The union of ``frames`` by name as one table, written by plans of ``at_once`` frames each, so that the driver does
    not hold one plan of them all. The first frame gives the schema; ``frames`` may be a generator."""
    rest, path, schema = iter(frames), None, None
    while own := list(islice(rest, at_once)):
        if path is None:
            spark, schema = importable(own[0].sparkSession), own[0].schema
            path = f"{shared_dir(spark)}/exemplar-{label}-{uuid.uuid4().hex}"
        reduce(DataFrame.unionByName, own).select(*schema.names).write.mode("append").parquet(path)
    if path is None:
        raise ValueError("no frames")
    out = spark.read.schema(schema).parquet(path)
    out._exemplar_path = path
    return out


def release(*tables: DataFrame) -> None:
    """Delete tables of :func:`materialize` that no later plan reads."""
    for t in tables:
        path = getattr(t, "_exemplar_path", None)
        if path:
            jvm = t.sparkSession._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def n_shuffle(spark: SparkSession) -> int:
    """Partitions that the session gives to a shuffle."""
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
