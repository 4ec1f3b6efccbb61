"""WARC transactions: records are written to archives and read back; request, response and metadata are joined into captures.

Every record is a gzip member of its own, and an archive is one row of Spark's own text writer: a lost executor's task is redone and its files are
committed once, in any store.  The writer's line separator is the tail of an empty member, so that an archive stays a plain sequence of members.
An archive takes records up to ARCHIVE_BYTES; a larger record has one of its own.  Archives are read as binary files and parsed as a stream,
record by record, by their Content-Length; archives of other makers, whole-file gzip or plain, are read as well.

Every row of the input gets identifiers of its own (task and place in it), so repeated page ids don't mix.  A revisit names the capture that it
repeats by page and target, next to the payload's digest.

Defined results: a null payload counts as empty; records with equal payloads of at least ``min_revisit`` bytes are one response (the least id; of
rows that share it, each) and revisits of it; shorter ones are all responses; rows that share an id are captures of their own; null ids are
responses unless another row has their payload, and then revisits; null urls are written as an empty target, and line ends in a header as %0D and
%0A; a payload of any length is written and read whole; an empty table gives an empty result; of the input only id, url and payload are read, whatever
its other columns are called.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, shared_folder

ARCHIVE_BYTES, BROADCAST_ROWS = 8 << 20, 500_000
END = "\r\n"
#: A gzip member of no bytes; its last eight bytes (checksum and length) are zero.
_EMPTY = bytes([0x1F, 0x8B, 8, 0, 0, 0, 0, 0, 0, 0xFF, 3, 0]) + bytes(8)
RECORDS = "record_id string, type string, concurrent_to string, refers_to string, refers_to_page string, refers_to_target string, target string, date string, payload_digest string, payload_bytes long, page string, declared_digest string"


def digests(pages: DataFrame, id_col: str, payload_col: str, *more: Column) -> DataFrame:
    """id, hex SHA-1 and bytes of the whole payload."""
    payload = F.coalesce(F.col(payload_col), F.lit("")).cast("binary")
    return pages.select(F.col(id_col).alias("id"), F.sha1(payload).alias("sha1"), F.octet_length(payload).cast("long").alias("bytes"), *more)


def _sha(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def _record(kind: str, rid: str, fields: list[tuple[str, str]], body: bytes) -> bytes:
    head = [("WARC-Type", kind), ("WARC-Record-ID", f"<{rid}>"), ("WARC-Date", "2020-01-01T00:00:00Z"), *fields, ("Content-Length", str(len(body)))]
    return ("WARC/1.1" + END + "".join(f"{k}: {v}{END}" for k, v in head) + END).encode() + body + (END * 2).encode()


def _line(value) -> str:
    """A header value on one line."""
    return "" if value is None else str(value).replace("\r", "%0D").replace("\n", "%0A")


def transactions(pages: DataFrame, id_col: str, url_col: str, payload_col: str, min_revisit: int, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Archives, a row each: three records (request, response or revisit, metadata) of every row of pages."""
    own = digests(pages, id_col, payload_col, F.coalesce(F.col(url_col), F.lit("")).alias("url"))
    first = own.filter(F.col("bytes") >= min_revisit).groupBy("sha1").agg(F.min("id").alias("first_id"), F.min_by("url", F.struct("id", "url")).alias("first_url"))
    # only ids and digests are dealt out; payloads stay where they were read unless there are very many revisits
    revisits = own.select("id", "sha1").join(first, "sha1").filter((F.col("first_id") < F.col("id")) | (F.col("id").isNull() & F.col("first_id").isNotNull())).distinct()
    revisits = materialise(revisits.select(F.col("id").alias("own_id"), F.col("sha1").alias("own_sha"), "first_id", "first_url"), "revisits")
    if revisits.count() <= BROADCAST_ROWS:
        revisits = F.broadcast(revisits)
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    source = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), payload.alias("payload"), F.sha1(payload.cast("binary")).alias("sha"))
    both = source.join(revisits, F.col("id").eqNullSafe(F.col("own_id")) & (F.col("sha") == F.col("own_sha")), "left")
    source = both.select(F.col("id").cast("string").alias("id"), F.col("first_id").cast("string").alias("first_id"), "first_url", "url", "payload")

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, made, waiting, size = TaskContext.get().partitionId(), 0, [], 0
        row = lambda: pa.RecordBatch.from_arrays([pa.array([b"".join([*waiting, _EMPTY[:-8]])], pa.large_binary())], names=["value"])
        for t in batches:
            for start in range(0, t.num_rows, 64):
                for r in t.slice(start, 64).to_pylist():
                    members = _capture(f"urn:capture:{task}-{made}", r)
                    made += 1
                    if size and size + len(members) > archive_bytes:
                        yield row()
                        waiting, size = [], 0
                    waiting.append(members)
                    size += len(members)
        if size:
            yield row()

    return source.mapInArrow(make, "value binary").select(F.col("value").cast("string"))


def _capture(base: str, r: dict) -> bytes:
    """The three records of a row, a gzip member each."""
    page, url, payload = _line(r["id"]), _line(r["url"]), r["payload"] or ""
    data = payload.encode()
    to = ("WARC-Target-URI", url)
    response = [to, ("WARC-Payload-Digest", f"sha1:{_sha(data)}"), ("WARC-Page-ID", page)]
    http = f"HTTP/1.1 200 OK{END}Content-Type: text/html; charset=utf-8{END}{END}"
    if r["first_id"] is None:
        main = _record("response", f"{base}:response", [*response, ("Content-Type", "application/http; msgtype=response")], http.encode() + data)
    else:
        same = [("WARC-Refers-To-Page-ID", _line(r["first_id"])), ("WARC-Refers-To-Target-URI", _line(r["first_url"])), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
        main = _record("revisit", f"{base}:response", [*response, *same], http.encode())
    link = ("WARC-Concurrent-To", f"<{base}:response>")
    asked = _record("request", f"{base}:request", [to, link, ("Content-Type", "application/http; msgtype=request")], f"GET {url} HTTP/1.1{END}{END}".encode())
    about = _record("metadata", f"{base}:metadata", [to, link, ("Content-Type", "application/warc-fields")], f"payload-bytes: {len(data)}{END}".encode())
    return b"".join(_member(x) for x in (asked, main, about))


def _member(record: bytes) -> bytes:
    out = zlib.compressobj(6, zlib.DEFLATED, 31)
    return out.compress(record) + out.flush()


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_revisit: int = 0, archive_bytes: int = ARCHIVE_BYTES) -> None:
    """Writes archives of at most archive_bytes (or of one capture that is larger) under path."""
    archives = transactions(pages, id_col, url_col, payload_col, min_revisit, archive_bytes)
    archives.write.option("lineSep", "\0" * 8).option("maxRecordsPerFile", 1).text(path)


def parse(source: bytes | io.IOBase) -> Iterator[dict]:
    """Records of an archive, one at a time; the digest of a response's payload is made anew."""
    f = io.BytesIO(source) if isinstance(source, bytes) else source
    while True:
        line = f.readline()
        if not line:
            return
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record begins with {line[:20]!r}")
        head: dict[str, str] = {}
        while (line := f.readline()) not in (b"\r\n", b""):
            key, _, value = line.decode().rstrip("\r\n").partition(":")
            head[key] = value.strip()
        if not line:
            raise ValueError("a record's head has no end")
        n = int(head["Content-Length"])
        body = f.read(n)
        if len(body) != n or f.read(4) != b"\r\n\r\n":
            raise ValueError(f"record {head.get('WARC-Record-ID')} is cut short")
        out = {"record_id": head["WARC-Record-ID"].strip("<>"), "type": head["WARC-Type"], "concurrent_to": head.get("WARC-Concurrent-To", "").strip("<>") or None}
        out |= {"refers_to": head.get("WARC-Refers-To", "").strip("<>") or None, "refers_to_page": head.get("WARC-Refers-To-Page-ID"), "refers_to_target": head.get("WARC-Refers-To-Target-URI")}
        out |= {"target": head.get("WARC-Target-URI"), "date": head.get("WARC-Date"), "page": head.get("WARC-Page-ID"), "declared_digest": head.get("WARC-Payload-Digest", "").removeprefix("sha1:") or None, "payload_digest": None, "payload_bytes": None}
        if out["type"] == "response":
            payload = body[body.find(b"\r\n\r\n") + 4 :]
            out |= {"payload_digest": _sha(payload), "payload_bytes": len(payload), "payload": payload}
        elif out["type"] == "metadata":
            fields = dict(x.split(": ", 1) for x in body.decode().split(END) if ": " in x)
            out["payload_bytes"] = int(fields["payload-bytes"]) if "payload-bytes" in fields else None
        yield out


def read_records(spark, path: str, with_payload: bool = False) -> DataFrame:
    """One row per record of the archives under path, gzipped or plain."""
    schema = RECORDS + (", payload binary" if with_payload else "")
    names = [x.strip().split(" ")[0] for x in schema.split(",")]
    kinds = {"payload_bytes": pa.int64(), "payload": pa.binary()}
    batch = lambda rows: pa.RecordBatch.from_arrays([pa.array([x.get(n) for x in rows], kinds.get(n, pa.string())) for n in names], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            for i in range(t.num_rows):
                raw = io.BytesIO(t.column(0)[i].as_buffer())
                zipped = raw.read(2) == _EMPTY[:2]
                raw.seek(0)
                rows: list[dict] = []
                size = 0
                for r in parse(gzip.GzipFile(fileobj=raw) if zipped else raw):
                    rows.append(r if with_payload else {k: v for k, v in r.items() if k != "payload"})
                    size += len(r.get("payload") or b"") if with_payload else 0
                    if len(rows) == 512 or size > 4 << 20:
                        yield batch(rows)
                        rows, size = [], 0
                if rows:
                    yield batch(rows)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, schema)


def captures(records: DataFrame) -> DataFrame:
    """One nested row per capture: the response or revisit with its request and metadata, joined through concurrent-to identifiers."""
    main = records.filter(F.col("type").isin("response", "revisit"))
    fields = lambda *names: F.struct(*(F.col(n) for n in names))
    side = records.filter(F.col("type").isin("request", "metadata") & F.col("concurrent_to").isNotNull())
    linked = side.groupBy(F.col("concurrent_to").alias("record_id")).agg(
        F.first(F.when(F.col("type") == "request", fields("record_id", "target", "date")), ignorenulls=True).alias("request"),
        F.first(F.when(F.col("type") == "metadata", fields("record_id", "payload_bytes")), ignorenulls=True).alias("metadata"),
    )
    rest = [c for c in main.columns if c not in ("concurrent_to",)]
    return main.select(*rest).join(linked, "record_id", "left").select(F.col("record_id"), F.struct(*(c for c in rest)).alias("response"), "request", "metadata")


def round_trip(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_revisit: int = 0) -> DataFrame:
    """Writes the archives to the shared folder and gives the digest row of each capture that is read back."""
    spark = pages.sparkSession
    path = shared_folder(spark, "archives")
    write_archives(pages, path, id_col, url_col, payload_col, min_revisit)
    got = captures(read_records(spark, path))
    kind = pages.schema[id_col].dataType
    r = "response."
    return got.select(
        F.when(F.col(r + "page") != "", F.col(r + "page")).cast(kind).alias(id_col),
        F.coalesce(F.col(r + "payload_bytes"), F.col("metadata.payload_bytes")).alias("payload_bytes"),
        F.coalesce(F.col(r + "payload_digest"), F.col(r + "declared_digest")).alias("payload_digest"),
        F.col(r + "type").alias("record_type"),
        F.when(F.col(r + "type") == "revisit", F.col(r + "refers_to_page")).cast(kind).alias("refers_to"),
        F.col("request.target").alias("target"),
    )
