"""Stored element tables: sorted by document and start, one directory per tag, so a twig reads only its tags."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.model import Twig

_stored: dict = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir. Where that is unset a temporary one serves, on one machine alone: on a cluster it is an error."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the cluster shares")
        where = _stored.setdefault("own", tempfile.mkdtemp(prefix="grove-elements-"))
    return where.rstrip("/")


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Writes a table once to the shared folder and reads it back, which cuts the plan."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass(frozen=True)
class Packed:
    """Documents as rows (doc_id, els), for cursor joins: els has the start, end, level and place of the tag among ``names`` of all elements, in order, as four runs of 32-bit numbers."""

    rows: DataFrame
    names: list[str]

    def levels(self) -> list[tuple[str, int]]:
        """The levels on which tags occur."""
        def run(batches):
            for b in batches:
                _, _, _, level, place = unpacked(b.column(1))
                found = np.unique((level << 8) + place)
                yield pa.RecordBatch.from_arrays([pa.array(found)], ["x"])

        return [(self.names[r["x"] & 255], r["x"] >> 8) for r in self.rows.select("doc_id", "els").mapInArrow(run, "x long").distinct().collect()]


def pack(number: np.ndarray, many: int, start, end, level, place) -> pa.Array:
    """els of documents 0 to many - 1; number: the document of each element, in order."""
    held = np.bincount(number, minlength=many)
    first = np.cumsum(held) - held
    at = np.arange(len(number)) + 3 * first[number]
    out = np.empty(4 * len(number), "<i4")
    for x in (start, end, level, place):
        out[at] = x
        at = at + held[number]
    offsets = np.append(0, np.cumsum(16 * held)).astype(np.int64)
    return pa.Array.from_buffers(pa.large_binary(), many, [None, pa.py_buffer(offsets), pa.py_buffer(out)]).cast(pa.binary())


def unpacked(els: pa.Array) -> tuple:
    """(document, start, end, level, place) of all elements."""
    els = els.cast(pa.large_binary())
    offsets = np.frombuffer(els.buffers()[1], np.int64, len(els) + 1, els.offset * 8)
    held = np.diff(offsets) // 16
    number = np.repeat(np.arange(len(els)), held)
    if not len(number):
        return (number,) * 5
    flat = np.frombuffer(els.buffers()[2], "<i4", 4 * len(number), int(offsets[0]))
    first = np.cumsum(held) - held
    at = np.arange(len(number)) + 3 * first[number]
    return number, *(flat[at + k * held[number]].astype(np.int64) for k in range(4))


def write_elements(elements: DataFrame, path: str) -> None:
    """Tag directories keep document order inside files; prefix paths stay a column, as there may be too many of them for directories.

    Rows are cut by ranges of (tag, document, start), so a tag has as many files as it has shares of the
    data, whether it lies in many documents or in one.
    """
    elements.repartitionByRange("tag", "doc_id", "start_pos").sortWithinPartitions("tag", "doc_id", "start_pos").write.partitionBy("tag").parquet(path)


def read_elements(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def scan_useful(elements: DataFrame, useful: DataFrame, twig: Twig) -> DataFrame:
    """Only the useful streams: a partition filter on the tags, then a semi-join on the stream's path."""
    return elements.where(F.col("tag").isin(twig.tags)).join(useful.select("path"), "path", "left_semi")


def dealt(spark: SparkSession, sf_dir: str, build, tags, cut: str, line_end: int) -> DataFrame | None:
    """The elements of each subtree of the tag ``cut`` together, where stored records give them so; else None."""
    make = getattr(build, "dealt", {}).get(cut)
    if make is None or "promo" in tags:
        return None
    document(spark, sf_dir, build)
    return make(_stored[spark.sparkContext.applicationId, sf_dir, build.__name__], tags, line_end)


def document(spark: SparkSession, sf_dir: str, build, values: bool = True) -> DataFrame:
    """The element table of a document, labelled and written at its first use in an application. Where only the labelled
    records are written (``build.records``), elements are made from them at each reading, and may come without values."""
    key = spark.sparkContext.applicationId, sf_dir, build.__name__
    if hasattr(build, "records"):
        if key not in _stored:
            _stored[key] = build.records(spark, sf_dir)
        return build.elements(_stored[key], values)
    if key not in _stored:
        path = f"{shared_dir(spark)}/{build.__name__}-{uuid.uuid4().hex}"
        write_elements(build(spark, sf_dir), path)
        _stored[key] = path
    return read_elements(spark, _stored[key])
