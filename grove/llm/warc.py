"""WARC archives as a Python data source.

Reading plans one partition per run of whole files, parses a record's headers first and seeks
past payloads that no pushed predicate or projection wants. Predicates on record_type and
page_id are pushed down by Spark where spark.sql.python.filterPushdown.enabled is set, and can
be given as options (recordType, payload=false) anywhere.
"""

from __future__ import annotations

import gzip
import uuid

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, In, InputPartition, WriterCommitMessage

from .store import neutral, new_path

MIN_REVISIT_BYTES = 100
PARTITION_BYTES = 64 << 20
FILE_BYTES = 256 << 20
SCHEMA = "record_type string, page_id long, target_uri string, payload_digest string, payload_bytes long, refers_to long, payload string"
_GZIP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Encoding: gzip\r\n\r\n"
_EMPTY = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"


def file_system(path: str):
    """(file system, path on it) of a URI or a plain local path."""
    if "://" in path or path.startswith("file:"):
        if path.startswith("file:"):
            return pafs.LocalFileSystem(), "/" + path[5:].lstrip("/")
        return pafs.FileSystem.from_uri(path)
    return pafs.LocalFileSystem(), path


def _line(name: str, value) -> str:
    return "" if value is None else f"{name}: {str(value).replace(chr(13), ' ').replace(chr(10), ' ')}\r\n"


def encode_record(row) -> bytes:
    """One record. A revisit has the HTTP head only; both carry digest and length of the full payload."""
    if row["record_type"] == "response":
        block = _GZIP + gzip.compress((row["payload"] or "").encode("utf-8"), 6, mtime=0)
    else:
        block = _EMPTY
    rid = row["page_id"]
    head = "WARC/1.1\r\n" + _line("WARC-Type", row["record_type"]) + _line("WARC-Record-ID", f"<urn:page:{'' if rid is None else rid}>")
    head += _line("WARC-Date", "1970-01-01T00:00:00Z") + _line("WARC-Target-URI", row["target_uri"]) + _line("WARC-Payload-Digest", f"sha256:{row['payload_digest']}")
    head += _line("WARC-Payload-Length", row["payload_bytes"])
    if row["record_type"] == "revisit":
        head += _line("WARC-Refers-To", f"<urn:page:{row['refers_to']}>")
        head += _line("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")
    head += _line("Content-Type", "application/http;msgtype=response") + _line("Content-Length", len(block))
    return head.encode("utf-8") + b"\r\n" + block + b"\r\n\r\n"


def _page(urn: str | None):
    tail = (urn or "").strip("<>").rpartition(":")[2]
    return int(tail) if tail else None


def read_records(stream, types=None, pages=None, payload: bool = True):
    """Tuples in the order of SCHEMA. Headers are parsed first; an unwanted record's block is skipped by a seek."""
    while True:
        line = stream.readline()
        if not line:
            return
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no WARC record at byte {stream.tell() - len(line)}")
        head = {}
        while (line := stream.readline()).strip():
            name, _, value = line.decode("utf-8").partition(":")
            head[name.lower()] = value.strip()
        size, kind, page = int(head["content-length"]), head["warc-type"], _page(head.get("warc-record-id"))
        end = stream.tell() + size
        if (types is None or kind in types) and (pages is None or page in pages):
            body = None
            if payload and kind == "response":
                http, _, entity = stream.read(size).partition(b"\r\n\r\n")
                body = (gzip.decompress(entity) if b"content-encoding: gzip" in http.lower() else entity).decode("utf-8")
            digest = head.get("warc-payload-digest", "").rpartition(":")[2] or None
            length = head.get("warc-payload-length")
            yield kind, page, head.get("warc-target-uri"), digest, int(length) if length else None, _page(head.get("warc-refers-to")), body
        stream.seek(end)


class _Files(InputPartition):
    def __init__(self, names):
        super().__init__(names)
        self.names = names


class WarcReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]
        self.payload = options.get("payload", "true").lower() != "false"
        self.types = {options["recordtype"]} if "recordtype" in options else None
        self.pages = None

    def partitions(self):
        fs, root = file_system(self.path)
        files = sorted((f for f in fs.get_file_info(pafs.FileSelector(root, allow_not_found=True)) if f.is_file and f.path.endswith(".warc")), key=lambda f: f.path)
        runs, held = [[]], 0
        for f in files:
            if runs[-1] and held + f.size > PARTITION_BYTES:
                runs.append([])
                held = 0
            runs[-1].append(f.path)
            held += f.size
        return [_Files(r) for r in runs]

    def read(self, partition):
        fs, _ = file_system(self.path)
        for name in partition.names:
            with fs.open_input_file(name) as raw:
                import io

                yield from read_records(io.BufferedReader(raw, 1 << 20), self.types, self.pages, self.payload)


class PushdownReader(WarcReader):
    """Takes over equality and membership tests on record_type and page_id; Spark keeps the rest."""

    def pushFilters(self, filters):
        for f in filters:
            values = {f.value} if isinstance(f, EqualTo) else set(f.value) if isinstance(f, In) else None
            if values is not None and f.attribute == ("record_type",):
                self.types = values if self.types is None else self.types & values
            elif values is not None and f.attribute == ("page_id",):
                self.pages = values if self.pages is None else self.pages & values
            else:
                yield f


class WarcWriter(DataSourceWriter):
    """Each task writes files under names of its own; only those of committed tasks stay."""

    def __init__(self, options):
        self.path = options["path"]

    def write(self, iterator):
        fs, root = file_system(self.path)
        fs.create_dir(root, recursive=True)
        names, out, size = [], None, 0
        for row in iterator:
            if out is None or size > FILE_BYTES:
                if out is not None:
                    out.close()
                names.append(f"{root}/part-{uuid.uuid4().hex}.tmp")
                out, size = fs.open_output_stream(names[-1]), 0
            data = encode_record(row)
            out.write(data)
            size += len(data)
        if out is not None:
            out.close()
        message = WriterCommitMessage()
        message.names = names
        return message

    def commit(self, messages):
        fs, root = file_system(self.path)
        fs.create_dir(root, recursive=True)
        for m in messages:
            for name in m.names if m is not None else []:
                fs.move(name, name[:-4] + ".warc")

    def abort(self, messages):
        fs, _ = file_system(self.path)
        for m in messages:
            for name in m.names if m is not None else []:
                fs.delete_file(name)


class WarcSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return PushdownReader(self.options) if self.options.get("pushdown", "false").lower() == "true" else WarcReader(self.options)

    def writer(self, schema, overwrite):
        return WarcWriter(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WarcSource)


def with_revisits(pages: DataFrame) -> DataFrame:
    """pages (page_id, url, html) -> records. Null html is empty; payloads below MIN_REVISIT_BYTES are always responses.

    Of equal longer payloads the smallest page_id is the response; a row without an id, and one
    that repeats the smallest id, is a response too.
    """
    pages, _, (page, url, html) = neutral(pages, "page_id", "url", "html")
    rows = pages.select(F.col(page).alias("page_id"), F.col(url).alias("target_uri"), F.coalesce(html, F.lit("")).alias("payload"))
    rows = rows.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_digest": F.sha2("payload", 256)})
    firsts = rows.where(F.col("payload_bytes") >= MIN_REVISIT_BYTES).groupBy(F.col("payload_digest").alias("d")).agg(
        F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").select("d", "first")
    joined = rows.join(firsts, (F.col("payload_digest") == F.col("d")) & (F.col("payload_bytes") >= MIN_REVISIT_BYTES), "left")
    again = F.coalesce(F.col("page_id") != F.col("first"), F.lit(False))
    return joined.select(
        F.when(again, "revisit").otherwise("response").alias("record_type"), F.col("page_id").cast("long").alias("page_id"), "target_uri", "payload_digest", "payload_bytes",
        F.when(again, F.col("first")).cast("long").alias("refers_to"), F.when(~again, F.col("payload")).alias("payload"))


def write_archive(pages: DataFrame) -> str:
    """Writes the records to a new folder of the shared store and returns its path."""
    spark = pages.sparkSession
    register(spark)
    path = new_path(spark, "warc")
    with_revisits(pages).write.format("warc").mode("append").save(path)
    return path


def read_archive(spark: SparkSession, path: str, **options) -> DataFrame:
    register(spark)
    return spark.read.format("warc").options(**options).load(path)


def roundtrip(pages: DataFrame) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) as the archives hold them.

    Length and digest of responses are recomputed from the payload that was read; a revisit's
    come from its headers.
    """
    back = read_archive(pages.sparkSession, write_archive(pages))
    full = F.col("payload").isNotNull()
    return back.select(
        "page_id", F.when(full, F.octet_length("payload")).otherwise(F.col("payload_bytes")).cast("long").alias("payload_bytes"),
        F.when(full, F.sha2("payload", 256)).otherwise(F.col("payload_digest")).alias("payload_digest"), "record_type", "refers_to")
