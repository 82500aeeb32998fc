"""WARC archives as a Python data source, for reading and writing.

Reading: one partition a file. Predicates on record type and on header fields are pushed down
(``pushFilters``, for which ``read_archive`` turns the session's setting on, or its options).
A record's headers are parsed first; the payload of a record that no predicate wants, or any if
``payload`` is off, is skipped undecoded (in an uncompressed file by seeking).

Writing: each task writes a file of its own name, records in gzip members of their own; the
driver's commit lists the files of the tasks that succeeded in a manifest of its own, and readers
read what the manifests of a path list, so a task that ran twice or was lost leaves nothing that
is read, and a later write adds to an archive.

Files are reached through ``pyarrow.fs``, so the path may be in any store it knows.

Defined results: a null payload is empty; null URLs and ids become empty fields and come back
as null; line breaks in header values are percent-encoded; equal payloads of at least
``least_bytes`` bytes: the record of the largest id is the response, records with other ids are
revisits of it (repeated rows of that id are responses too; a null id is never referred to);
an empty table gives an archive without records; other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import json
import uuid
from urllib.parse import quote, unquote

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, WriterCommitMessage

MANIFEST = "_manifest-"  # a file a job
SCHEMA = "record_id string, record_type string, target_uri string, date string, payload_digest string, payload_length long, refers_to string, payload binary"
#: Names of the fields (fixed values of the format; the length of a revisited payload is an extension).
FIELDS = {"record_id": "WARC-Record-ID", "record_type": "WARC-Type", "target_uri": "WARC-Target-URI", "date": "WARC-Date", "payload_digest": "WARC-Payload-Digest", "payload_length": "X-Payload-Length", "refers_to": "WARC-Refers-To"}
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BATCH_BYTES, SALTS = 8 << 20, 16


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(row: dict) -> bytes:
    """One record as bytes."""
    payload = row["payload"] or b""
    kind = row["record_type"]
    body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=UTF-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    if kind != "revisit":
        body += payload
    safe = lambda v: quote(str(v), safe="".join(map(chr, range(33, 127))).replace("%", ""))
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{safe(row['record_id']) if row['record_id'] is not None else ''}>", f"WARC-Date: {row['date']}"]
    if row["target_uri"] is not None:
        head.append(f"WARC-Target-URI: {safe(row['target_uri'])}")
    head += [f"WARC-Payload-Digest: sha1:{digest(payload)}", f"X-Payload-Length: {len(payload)}"]
    if kind == "revisit":
        head += [f"WARC-Refers-To: <urn:page:{safe(row['refers_to'])}>", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def _plain(field: str, value: str | None):
    if value is None:
        return None
    if field in ("record_id", "refers_to"):
        return unquote(value.removeprefix("<urn:page:").removesuffix(">")) or None
    if field == "payload_digest":
        return value.removeprefix("sha1:")
    if field == "payload_length":
        return int(value)
    return unquote(value) if field == "target_uri" else value


def records(stream, wanted: dict[str, set], payload: bool):
    """Rows of a stream that pass ``wanted`` (allowed values by column)."""
    while True:
        line = stream.readline()
        if not line:
            return
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not a WARC record: {line[:40]!r}")
        head = {}
        while (line := stream.readline()).strip():
            name, _, value = line.decode().partition(":")
            head[name.strip().lower()] = value.strip()
        size = int(head["content-length"])
        row = {c: _plain(c, head.get(f.lower())) for c, f in FIELDS.items()}
        fits = all(row[c] in values for c, values in wanted.items())
        if not fits or not payload or row["record_type"] == "revisit":
            stream.seek(size, io.SEEK_CUR)
            if fits:
                yield row | {"payload": None}
            continue
        block = stream.read(size)
        body = block[block.index(b"\r\n\r\n") + 4 :] if block.startswith(b"HTTP/") else block
        if row["payload_digest"] and digest(body) != row["payload_digest"]:
            raise ValueError(f"the payload of {row['record_id']} differs from its digest")
        yield row | {"payload": body}


class WarcFile(InputPartition):
    pass


class WarcReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.payload = options["path"], str(options.get("payload", "true")).lower() == "true"
        self.wanted = {c: set(v) for c, v in json.loads(options.get("wanted", "{}")).items()}

    def partitions(self):
        store, path = fs.FileSystem.from_uri(self.path)
        if store.get_file_info(path).type == fs.FileType.File:
            names = [path]
        else:
            found = [x.path for x in store.get_file_info(fs.FileSelector(path, recursive=True))]
            lists = [x for x in found if x.rpartition("/")[2].startswith(MANIFEST)]
            names = {x for x in found if x.endswith((".warc", ".warc.gz"))} if not lists else set()
            for at in lists:
                with store.open_input_stream(at) as f:
                    names |= {f"{path}/{n}" for n in json.loads(f.read())}
            names = sorted(names)
        return [WarcFile(n) for n in names] or [WarcFile(None)]

    def read(self, partition):
        if partition.value is None:
            return
        kind = pa.schema([(c, pa.int64() if c == "payload_length" else pa.string()) for c in FIELDS] + [("payload", pa.binary())])
        store, _ = fs.FileSystem.from_uri(self.path)
        with store.open_input_file(partition.value) as raw:
            packed = partition.value.endswith(".gz")
            stream = io.BufferedReader(gzip.GzipFile(fileobj=raw) if packed else raw, 1 << 20)
            rows, held = [], 0
            for row in records(stream, self.wanted, self.payload):
                rows.append(row)
                held += 300 + len(row["payload"] or b"")
                if held >= BATCH_BYTES:
                    yield pa.RecordBatch.from_pylist(rows, schema=kind)
                    rows, held = [], 0
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema=kind)


class FilteringWarcReader(WarcReader):
    def pushFilters(self, filters):
        for f in filters:
            column = f.attribute[0] if isinstance(f, (EqualTo, In)) and len(f.attribute) == 1 else None
            if column in FIELDS:
                values = set(f.value) if isinstance(f, In) else {f.value}
                self.wanted[column] = self.wanted.get(column, values) & values
            else:
                yield f


class WarcWriter(DataSourceArrowWriter):
    def __init__(self, options):
        self.path, self.packed = options["path"], str(options.get("compression", "gzip")) == "gzip"

    def write(self, iterator):
        store, path = fs.FileSystem.from_uri(self.path)
        store.create_dir(path, recursive=True)
        name = f"part-{uuid.uuid4().hex}.warc" + ".gz" * self.packed
        n = 0
        with store.open_output_stream(f"{path}/{name}", compression=None) as out:
            for batch in iterator:
                for row in batch.to_pylist():
                    raw = record(row)
                    out.write(gzip.compress(raw, 4, mtime=0) if self.packed else raw)
                    n += 1
        return Written(name if n else None)

    def commit(self, messages):
        store, path = fs.FileSystem.from_uri(self.path)
        store.create_dir(path, recursive=True)
        with store.open_output_stream(f"{path}/{MANIFEST}{uuid.uuid4().hex}.json", compression=None) as out:
            out.write(json.dumps(sorted(m.name for m in messages if m and m.name)).encode())

    def abort(self, messages):
        store, path = fs.FileSystem.from_uri(self.path)
        for m in messages:
            if m and m.name:
                store.delete_file(f"{path}/{m.name}")


class Written(WriterCommitMessage):
    def __init__(self, name):
        self.name = name


class WarcSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        pushes = str(self.options.get("pushdown", "false")) == "true"
        return (FilteringWarcReader if pushes else WarcReader)(self.options)

    def writer(self, schema, overwrite):
        return WarcWriter(self.options)


def read_archive(spark: SparkSession, path: str, payload: bool = True, **wanted: list) -> DataFrame:
    """The records under ``path``; ``wanted`` gives allowed values by column, e.g.
    ``record_type=["response"]``."""
    spark.dataSource.register(WarcSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("warc").options(pushdown="true", payload=str(payload).lower(), wanted=json.dumps(wanted)).load(path)


def write_archive(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", date: str = "2024-01-01T00:00:00Z", least_bytes: int = 0, compression: str = "gzip") -> None:
    """Write a record for each row; equal payloads become revisits."""
    pages.sparkSession.dataSource.register(WarcSource)
    payload = F.coalesce(F.encode(F.col(html_col).cast("string"), "UTF-8"), F.lit(b""))
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"), payload.alias("payload"), F.sha1(payload).alias("sha"))
    # The small columns find the responses; payloads only meet the few rows that are revisits.
    small = rows.where(F.length("payload") >= least_bytes).select("id", "sha")
    first = small.groupBy("sha").agg(F.max("id").alias("response"), F.count(F.lit(1)).alias("n")).where("n > 1 and response is not null").select("sha", "response")
    # A very common payload is dealt by salt, so that its rows don't meet in one task.
    first = first.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    small = small.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int"))
    again = small.join(first, ["sha", "salt"]).where(~F.col("id").eqNullSafe(F.col("response"))).distinct()
    again = again.select(F.col("id").alias("again_id"), F.col("sha").alias("again_sha"), "response")
    same = F.col("id").eqNullSafe(F.col("again_id")) & (F.col("sha") == F.col("again_sha"))
    out = rows.join(again, same, "left").select(
        F.col("id").cast("string").alias("record_id"),
        F.when(F.col("response").isNull(), "response").otherwise("revisit").alias("record_type"),
        F.col("url").alias("target_uri"),
        F.lit(date).alias("date"),
        F.lit(None).cast("string").alias("payload_digest"),
        F.length("payload").cast("long").alias("payload_length"),
        F.col("response").cast("string").alias("refers_to"),
        "payload",
    )
    out.write.format("warc").mode("append").option("compression", compression).save(path)
