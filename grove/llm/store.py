"""Intermediate tables in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir. Where that is unset a temporary one serves, on one machine alone: on a cluster it is an error."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the cluster shares")
        where = getattr(shared_dir, "_own", None)
        if where is None:
            where = shared_dir._own = tempfile.mkdtemp(prefix="grove-shared-")
    return where.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write a table once and read it back: cuts the lineage and survives lost executors."""
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def neutral(df: DataFrame, *wanted: str) -> tuple[DataFrame, list[str], list[str]]:
    """(the table with columns c0, c1, ..., its own names, the new names of the wanted columns).

    Whatever an input's columns are called - like an operator's own, alike but for case, with dots -
    cannot clash then. A wanted name means the first column of exactly that name, or else the first that differs in case only.
    """
    names = list(df.columns)
    found = []
    for w in wanted:
        at = [i for i, n in enumerate(names) if n == w] or [i for i, n in enumerate(names) if n.lower() == w.lower()]
        if not at:
            raise ValueError(f"no column {w!r} among {names}")
        found.append(f"c{at[0]}")
    return df.toDF(*[f"c{i}" for i in range(len(names))]), names, found


def restored(df: DataFrame, names: list[str], **outputs: Column) -> DataFrame:
    """The columns c0, c1, ... under their own names again, without those that an output replaces, and the outputs."""
    taken = {o.lower() for o in outputs}
    kept = [i for i, n in enumerate(names) if n.lower() not in taken]
    return df.select(*[F.col(f"c{i}") for i in kept], *[c.alias(f"o{k}") for k, c in enumerate(outputs.values())]).toDF(*[names[i] for i in kept], *outputs)
