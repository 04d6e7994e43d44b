"""WARC archives as a PySpark data source.

Writing makes one archive (or more, by size) for each task; only the files that
a finished job committed are listed in its manifest, so files of lost or repeated
tasks are never read. Record headers stand uncompressed before their block and
the payload is deflated inside it, so a reader parses headers first and skips a
block it does not need by its length, without inflating it. Partitions are planned
from the manifests' record offsets; record types and equality conditions on header
columns are checked on the header alone, whether given as options or pushed down
by Spark (spark.sql.python.filterPushdown.enabled).

Defined results: a null payload is an empty one; a null id or address is kept as
null; repeated rows are written as often as they occur; an empty table gives an
archive without records. A payload that is read is checked against its length and
digest (option verify, on by default): a corrupt block stops the job. Archives from
elsewhere get length and digest from the payload where their headers have none; with
gzip they are read as a stream. Reading knows a fixed set of columns; rows to be written
may have others, which are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, WriterCommitMessage

from privnn.llm.common import new_path, settle

SCHEMA = "page_id long, url string, record_type string, date string, payload_bytes long, payload_digest string, refers_to long, payload binary"
PLAIN = "".join(chr(c) for c in range(33, 127) if chr(c) != "%")
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def _filesystem(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith(("file:", "/")) else (fs.LocalFileSystem(), path)


def _urn(value: int | None) -> str:
    return f"<urn:page:{'null' if value is None else value}>"


def _from_urn(value: str | None) -> int | None:
    text = (value or "").strip("<>").rpartition(":")[2]
    return int(text) if text.lstrip("-").isdigit() else None


def record(row: dict, date: str) -> bytes:
    """One WARC record. row: page_id, url, payload, record_type, payload_bytes,
    payload_digest (hex SHA-1) and refers_to."""
    head = ["WARC/1.1", f"WARC-Type: {row['record_type']}", f"WARC-Record-ID: {_urn(row['page_id'])}", f"WARC-Date: {date}"]
    if row["url"] is not None:
        head.append(f"WARC-Target-URI: {quote(row['url'], safe=PLAIN)}")
    head.append(f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(row['payload_digest'])).decode()}")
    head.append(f"WARC-Payload-Length: {row['payload_bytes']}")
    body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if row["record_type"] == "revisit":
        head += [f"WARC-Refers-To: {_urn(row['refers_to'])}", f"WARC-Profile: {PROFILE}"]
        body += b"\r\n"
    else:
        packed = zlib.compress(row["payload"] or b"", 1)
        body += b"Content-Encoding: deflate\r\nContent-Length: %d\r\n\r\n" % len(packed) + packed
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


@dataclass
class Written(WriterCommitMessage):
    files: list


class WarcWriter(DataSourceArrowWriter):
    def __init__(self, options: dict) -> None:
        self.path = options["path"]
        self.date = options.get("date", "1970-01-01T00:00:00Z")
        self.file_bytes = int(options.get("file_bytes", 256 << 20))
        self.split_bytes = int(options.get("split_bytes", 16 << 20))

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        fs, root = _filesystem(self.path)
        fs.create_dir(root, recursive=True)
        files, out, at, marks = [], None, 0, []
        names = ["page_id", "url", "payload", "record_type", "payload_bytes", "payload_digest", "refers_to"]
        for batch in iterator:
            columns = [batch.column(batch.schema.get_field_index(n)) for n in names]
            for i in range(len(batch)):
                data = record({n: c[i].as_py() for n, c in zip(names, columns, strict=True)}, self.date)
                if out is not None and at >= self.file_bytes:
                    out.close()
                    files.append({"name": name, "bytes": at, "marks": marks})
                    out = None
                if out is None:
                    name, at, marks = f"{uuid.uuid4().hex}.warc", 0, []
                    out = fs.open_output_stream(f"{root}/{name}")
                if not marks or at - marks[-1] >= self.split_bytes:
                    marks.append(at)
                out.write(data)
                at += len(data)
        if out is not None:
            out.close()
            files.append({"name": name, "bytes": at, "marks": marks})
        return Written(files)

    def commit(self, messages: list) -> None:
        fs, root = _filesystem(self.path)
        fs.create_dir(root, recursive=True)
        with fs.open_output_stream(f"{root}/manifest-{uuid.uuid4().hex}.json") as out:
            out.write(json.dumps([f for m in messages if m for f in m.files]).encode())

    def abort(self, messages: list) -> None:
        fs, root = _filesystem(self.path)
        for m in messages:
            for f in m.files if m else []:
                fs.delete_file(f"{root}/{f['name']}")


@dataclass
class Piece(InputPartition):
    path: str
    start: int
    end: int


class _Buffer:
    """Reads ahead, and skips without reading where the source can seek."""

    def __init__(self, source, at: int, size: int | None) -> None:
        self.source, self.at, self.size, self.data, self.pos = source, at, size, b"", 0
        if size is not None:
            source.seek(at)

    def where(self) -> int:
        return self.at + self.pos

    def more(self) -> bool:
        got = self.source.read(1 << 20)
        self.at, self.data, self.pos = self.at + self.pos, self.data[self.pos :] + got, 0
        return bool(got)

    def header(self) -> bytes | None:
        while (end := self.data.find(b"\r\n\r\n", self.pos)) < 0:
            if not self.more():
                return None
        out = self.data[self.pos : end]
        self.pos = end + 4
        return out

    def take(self, n: int) -> bytes:
        while len(self.data) - self.pos < n and self.more():
            pass
        out = self.data[self.pos : self.pos + n]
        self.pos += len(out)
        return out

    def skip(self, n: int) -> None:
        if len(self.data) - self.pos >= n:
            self.pos += n
        elif self.size is None:
            while n and (got := len(self.take(min(n, 1 << 20)))):
                n -= got
        else:
            self.at, self.data, self.pos = self.where() + n, b"", 0
            self.source.seek(min(self.at, self.size))


def _fields(header: bytes) -> dict[str, str]:
    lines = header.decode("utf-8", "replace").split("\r\n")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:] if ":" in x)}


def _row(fields: dict[str, str]) -> dict:
    digest = fields.get("warc-payload-digest", "")
    if digest.startswith("sha1:"):
        digest = base64.b32decode(digest[5:]).hex() if len(digest) == 37 else digest[5:].lower()
    size = fields.get("warc-payload-length")
    return {
        "page_id": _from_urn(fields.get("warc-record-id")), "url": unquote(fields["warc-target-uri"]) if "warc-target-uri" in fields else None,
        "record_type": fields.get("warc-type"), "date": fields.get("warc-date"), "payload_bytes": int(size) if size else None,
        "payload_digest": digest or None, "refers_to": _from_urn(fields.get("warc-refers-to")), "payload": None,
    }


def _payload(block: bytes) -> bytes:
    head, _, body = block.partition(b"\r\n\r\n")
    fields = _fields(b"\r\n" + head)
    encoding = fields.get("content-encoding", "")
    if encoding in ("deflate", "gzip"):
        return zlib.decompress(body, 47)
    return body


class WarcReader(DataSourceReader):
    def __init__(self, schema, options: dict) -> None:
        self.path, self.names = options["path"], schema.fieldNames()
        self.types = [f.dataType.simpleString() for f in schema.fields]
        wanted = options.get("record_types")
        self.conditions: list[tuple[str, set]] = [("record_type", set(wanted.split(",")))] if wanted else []
        self.split = int(options.get("split_bytes", 64 << 20))
        self.verify = options.get("verify", "true") == "true"

    def partitions(self) -> list[Piece]:
        from pyarrow import fs as pafs

        fs, root = _filesystem(self.path)
        if fs.get_file_info(root).type == pafs.FileType.File:
            return [Piece(self.path, 0, fs.get_file_info(root).size)]
        found = fs.get_file_info(pafs.FileSelector(root))
        pieces = []
        for info in found:
            if info.base_name.startswith("manifest-"):
                with fs.open_input_stream(info.path) as f:
                    listed = json.loads(f.read())
                for x in listed:
                    marks = [x["marks"][0]] if x["marks"] else [0]
                    for m in x["marks"]:
                        if m - marks[-1] >= self.split:
                            marks.append(m)
                    pieces += [Piece(f"{self.path}/{x['name']}", s, e) for s, e in zip(marks, [*marks[1:], x["bytes"]], strict=True)]
        if not any(i.base_name.startswith("manifest-") for i in found):  # archives from elsewhere
            pieces = [Piece(f"{self.path}/{i.base_name}", 0, i.size) for i in found if i.base_name.endswith((".warc", ".warc.gz"))]
        return pieces or [Piece("", 0, 0)]

    def read(self, partition: Piece) -> Iterator[pa.RecordBatch]:
        kinds = {"bigint": pa.int64(), "string": pa.string(), "binary": pa.binary(), "int": pa.int32()}
        schema = pa.schema([(n, kinds[t]) for n, t in zip(self.names, self.types, strict=True)])
        rows: list[dict] = []
        size = 0
        for row in self._rows(partition) if partition.path else ():
            rows.append(row)
            size += len(row["payload"] or b"") + 200
            if size > 16 << 20 or len(rows) >= 8192:
                yield pa.RecordBatch.from_pylist([{n: r[n] for n in self.names} for r in rows], schema)
                rows, size = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist([{n: r[n] for n in self.names} for r in rows], schema)

    def _rows(self, piece: Piece) -> Iterator[dict]:
        fs, path = _filesystem(piece.path)
        packed = path.endswith(".gz")
        with fs.open_input_stream(path, compression="gzip") if packed else fs.open_input_file(path) as source:
            buffer = _Buffer(source, piece.start, None if packed else piece.end)
            while (packed or buffer.where() < piece.end) and (header := buffer.header()) is not None:
                fields = _fields(header.lstrip(b"\r\n"))
                length = int(fields.get("content-length", 0))
                row = _row(fields)
                if any(row.get(n) not in values for n, values in self.conditions):
                    buffer.skip(length + 4)
                elif row["record_type"] != "revisit" and ("payload" in self.names or (row["payload_bytes"] is None and "payload_bytes" in self.names)):
                    row["payload"] = _payload(buffer.take(length))
                    self._check(row)
                    buffer.skip(4)
                    yield row
                else:
                    buffer.skip(length + 4)
                    yield row

    def _check(self, row: dict) -> None:
        digest = hashlib.sha1(row["payload"]).hexdigest()
        if row["payload_bytes"] is None:  # a foreign header: its digest may be of the encoded block
            row["payload_bytes"], row["payload_digest"] = len(row["payload"]), row["payload_digest"] or digest
        elif self.verify and (row["payload_bytes"], row["payload_digest"]) != (len(row["payload"]), digest):
            raise ValueError(f"corrupt record {row['page_id']}: its payload is not what its header says")


class PushingWarcReader(WarcReader):
    """Takes equality filters from Spark, which must have
    spark.sql.python.filterPushdown.enabled; Spark refuses this reader otherwise."""

    def pushFilters(self, filters: list):  # noqa: N802
        for f in filters:
            name = f.attribute[0] if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if name in self.names and name != "payload" and isinstance(f, EqualTo):
                self.conditions.append((name, {f.value}))
            elif name in self.names and name != "payload" and isinstance(f, In):
                self.conditions.append((name, set(f.value)))
            else:
                yield f


class WarcSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> WarcReader:
        kind = PushingWarcReader if self.options.get("pushdown") == "true" else WarcReader
        return kind(schema, dict(self.options))

    def writer(self, schema, overwrite: bool) -> WarcWriter:
        return WarcWriter(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WarcSource)


def with_revisits(pages: DataFrame, least_bytes: int = 1000, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Rows for the writer. Of equal payloads of at least least_bytes the one with
    the largest id is the response and the others revisit it; rows that share
    that id are all responses, rows without an id too. The payloads themselves
    are not grouped: only ids of revisits join them."""
    payload = F.coalesce(F.col(html_col).cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), payload.alias("payload"))
    rows = rows.withColumn("payload_digest", F.sha1("payload")).withColumn("payload_bytes", F.octet_length("payload").cast("long"))
    narrow = settle(rows.where((F.col("payload_bytes") >= least_bytes) & F.col("page_id").isNotNull()).select("page_id", "payload_digest"), "digests")
    groups = settle(narrow.groupBy("payload_digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1").drop("n"), "copies")
    revisits = settle(narrow.join(groups, "payload_digest").where("page_id < keeper").select(F.col("page_id").alias("_p"), F.col("payload_digest").alias("_d"), "keeper").distinct(), "revisits")
    joined = rows.join(revisits, (F.col("page_id") == F.col("_p")) & (F.col("payload_digest") == F.col("_d")), "left")
    revisit = F.col("keeper").isNotNull() & (F.col("payload_bytes") >= least_bytes)
    return joined.select(
        "page_id", "url", F.when(~revisit, F.col("payload")).alias("payload"), F.when(revisit, "revisit").otherwise("response").alias("record_type"),
        "payload_bytes", "payload_digest", F.when(revisit, F.col("keeper")).alias("refers_to"),
    )


def write(rows: DataFrame, path: str, **options) -> None:
    register(rows.sparkSession)
    rows.write.format("warc").mode("append").options(**options).save(path)


def read(spark: SparkSession, path: str, schema: str | None = None, **options) -> DataFrame:
    register(spark)
    options = {"pushdown": spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")} | options
    return spark.read.format("warc").schema(schema or SCHEMA).options(**options).load(path)


def op3_warc(spark, sf_dir: str) -> DataFrame:
    path = new_path(spark, "warc")
    write(with_revisits(spark.read.parquet(f"{sf_dir}/pages.parquet")), path)
    return read(spark, path, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


OP3_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, CAST(octet_length(encode(h)) AS BIGINT) AS payload_bytes, sha1(h) AS payload_digest FROM p),
k AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS keeper FROM d)
SELECT page_id, payload_bytes, payload_digest,
  CASE WHEN payload_bytes >= 1000 AND page_id < keeper THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN payload_bytes >= 1000 AND page_id < keeper THEN keeper END AS refers_to
FROM k
"""
