"""Tables that an operator writes for itself and reads again: they cut lineage and survive lost executors.

They go to the folder named by ``spark.checkpoint.dir``, which a cluster shares;
where that is unset, to the warehouse, or in local mode to a temporary folder.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []


def folder(spark: SparkSession) -> str:
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/scratch"
    if not _own:
        path = tempfile.mkdtemp(prefix="modelreuse-")
        atexit.register(shutil.rmtree, path, True)
        _own.append("file://" + path)
    return _own[0]


def stored(df: DataFrame, tag: str, by: str | None = None) -> DataFrame:
    """``df`` as a table of its own; ``by`` is a column whose values get folders, so that a filter reads its value alone."""
    spark = df.sparkSession
    path = f"{folder(spark)}/{tag}-{uuid.uuid4().hex}"
    w = df.write.partitionBy(by) if by else df.write
    w.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Delete stored tables that nothing reads any more."""
    for t in tables:
        path = getattr(t, "_scratch", None)
        if path:
            p = t.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(p, True)
