"""The store of models: one row each, in Parquet, partitioned by family."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.learn import Model

SCHEMA = (
    "model_id string, family string, spec string, version long, exact boolean, lb long, ub long, pred string, n double, ones double, "
    "centres array<array<double>>, counts array<double>, weights array<double>, covariances array<array<array<double>>>, coef array<double>"
)
_ARRAYS = ("centres", "counts", "weights", "covariances", "coef")


def rows(spark: SparkSession, models: dict[str, Model], spec: str, version: int = 1, ranges: dict | None = None, preds: dict | None = None) -> DataFrame:
    """``models`` as catalog rows. ``spec`` names the features: models of different specs never merge."""
    data = []
    for name, m in models.items():
        lb, ub = (ranges or {}).get(name, (None, None))
        data.append((name, m.family, spec, version, m.exact, lb, ub, (preds or {}).get(name), m.n, m.ones, *[None if getattr(m, a) is None else np.asarray(getattr(m, a), float).tolist() for a in _ARRAYS]))
    return spark.createDataFrame(data, SCHEMA)


def append(df: DataFrame, path: str) -> None:
    df.write.mode("append").partitionBy("family").parquet(path)


def newest(spark: SparkSession, path: str, family: str, spec: str, as_of: int | None = None) -> DataFrame:
    """The newest version (up to ``as_of``) of each model of a family; the family is a partition, so others aren't read."""
    df = spark.read.schema(SCHEMA).parquet(path).where((F.col("family") == family) & (F.col("spec") == spec))
    if as_of is not None:
        df = df.where(F.col("version") <= as_of)
    return df.groupBy("model_id").agg(F.max_by(F.struct(*[c for c in df.columns if c != "model_id"]), "version").alias("r")).select("model_id", "r.*")


def models(df: DataFrame) -> dict[str, Model]:
    out = {}
    for r in df.collect():
        out[r["model_id"]] = Model(r["family"], r["n"], ones=r["ones"], exact=r["exact"], info={"lb": r["lb"], "ub": r["ub"], "pred": r["pred"]}, **{a: None if r[a] is None else np.array(r[a], float) for a in _ARRAYS})
    return out
