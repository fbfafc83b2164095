"""WARC archives, index first.

Writing: each task writes archives of bounded size (each record a gzip member of its own) into the
shared folder and returns an index row per record: file, offset, length, URL and payload digest. The
index is stored before anything reads it, and only files of successful attempts stand in it. Of records
with equal payloads of at least `min_revisit` bytes the one with the least page_id is a response; the
others are revisits that carry the HTTP header only and refer to it.

Reading: index rows are selected first; those of one stretch of a file are sorted by offset, near ones
are coalesced into one byte range, and records are parsed from these ranges. Payload lengths and digests are recomputed
for responses and compared with the headers.

Cases: null html is an empty payload; null URLs and ids leave their header out; a repeated page_id with
the same payload refers to itself only through its first record: rows that equal the least in id and
payload are all responses. An empty table gives an empty index and result.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import uuid
from urllib.parse import quote

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import shared_dir, stored

FILE_BYTES = 64 << 20
RANGE_BYTES, GAP_BYTES = 4 << 20, 64 << 10
INDEX = "page_id long, url string, file string, offset long, length long, payload_digest string, payload_bytes long, record_type string, refers_to long"
READ = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"
TASKS = 20_000
ROWS_AT_ONCE = 256


def _batch(rows: list[tuple], schema: str):
    """An Arrow batch of rows: whole numbers stay whole, nulls or not."""
    import pyarrow as pa

    types = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    fields = [x.split() for x in schema.split(", ")]
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, type=types[k]) for c, (_, k) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])


def payload_digest(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def _urn(page_id) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def record(page_id, url, payload: bytes, digest: str, kind: str, refers_to, date: str = "2024-01-01T00:00:00Z") -> bytes:
    """One WARC/1.1 record as bytes."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + payload if kind == "response" else http
    head = [("WARC-Type", kind), ("WARC-Record-ID", _urn(page_id)), ("WARC-Date", date)]
    head += [("WARC-Target-URI", quote(url, safe="%/:=&?~#+!$,;'@()*[]"))] if url is not None else []
    head += [("WARC-Payload-Digest", f"sha1:{digest}"), ("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    head += [("X-Page-Id", str(page_id))] if page_id is not None else []
    if kind == "revisit":
        head += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", _urn(refers_to)), ("X-Refers-To-Page-Id", str(refers_to))]
    return "".join(["WARC/1.1\r\n", *(f"{k}: {v}\r\n" for k, v in head), "\r\n"]).encode() + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes, int]:
    """Headers of one record, its payload, and the payload length its HTTP header states."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    http, _, payload = rest[: int(fields["Content-Length"])].partition(b"\r\n\r\n")
    stated = next(int(x.split(b": ")[1]) for x in http.split(b"\r\n") if x.startswith(b"Content-Length: "))
    return fields, payload, stated


def write(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_revisit: int = 0, file_bytes: int = FILE_BYTES) -> DataFrame:
    """Writes the archives and returns their stored index."""
    html = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), html.alias("html"), F.sha1(html.cast("binary")).alias("sha1"), F.octet_length(html).alias("size"))
    # revisits only: (digest, least id) of payloads that more than one record has
    first = (rows.where(F.col("size") >= min_revisit).groupBy("sha1").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").select("sha1", "first_id"))
    # the narrow side of each record that revisits, so that html meets a small table
    revisits = (rows.select("page_id", "sha1").join(first, "sha1").where("page_id <> first_id or page_id is null and first_id is not null")
                .groupBy("page_id", "sha1").agg(F.min("first_id").alias("refers_to")))
    revisits = stored(revisits).withColumnsRenamed({"page_id": "p", "sha1": "d"})
    joined = rows.join(revisits, F.col("page_id").eqNullSafe(F.col("p")) & (F.col("sha1") == F.col("d")), "left").select("page_id", "url", "html", "refers_to")

    def run(batches):
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root, recursive=True)
        out, name, at = None, "", 0
        try:
            for batch in batches:
                for begin in range(0, batch.num_rows, ROWS_AT_ONCE):
                    index = []
                    for page_id, url, html_, refers in zip(*(batch.slice(begin, ROWS_AT_ONCE).column(c).to_pylist() for c in ("page_id", "url", "html", "refers_to")), strict=True):
                        if out is None or at >= file_bytes:
                            if out is not None:
                                out.close()
                            name, at = f"{root}/{uuid.uuid4().hex}.warc.gz", 0
                            out = store.open_output_stream(name, compression=None)
                        payload = html_.encode()
                        kind, digest = "response" if refers is None else "revisit", payload_digest(payload)
                        member = gzip.compress(record(page_id, url, payload, digest, kind, refers), 5, mtime=0)
                        out.write(member)
                        index.append((page_id, url, name, at, len(member), digest, len(payload), kind, refers))
                        at += len(member)
                    yield _batch(index, INDEX)
        finally:
            if out is not None:
                out.close()

    return stored(joined.mapInArrow(run, INDEX))


def read(index: DataFrame, folder: str, range_bytes: int = RANGE_BYTES, gap_bytes: int = GAP_BYTES) -> DataFrame:
    """Reads the records of the selected index rows back: (page_id, url, payload_bytes, payload_digest, record_type, refers_to, payload)."""
    near = index.select("file", "offset", "length").withColumn("stretch", F.floor(F.col("offset") / range_bytes))
    size = near.agg(F.sum("length")).first()[0] or 0  # as many tasks as there are ranges, of the archives' size and not the index's
    near = near.repartition(min(size // range_bytes + 1, TASKS), "file", "stretch").sortWithinPartitions("file", "offset")

    def run(batches):
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(folder)

        def ranges():
            held: list[tuple[str, int, int]] = []
            for batch in batches:
                for x in zip(*(batch.column(c).to_pylist() for c in ("file", "offset", "length")), strict=True):
                    if held and (x[0] != held[0][0] or x[1] - (held[-1][1] + held[-1][2]) > gap_bytes or x[1] + x[2] - held[0][1] > range_bytes):
                        yield held
                        held = []
                    held.append(x)
            if held:
                yield held

        for held in ranges():
            rows = []
            with store.open_input_file(held[0][0]) as f:
                begin = held[0][1]
                data = f.read_at(held[-1][1] + held[-1][2] - begin, begin)
            for _, offset, length in held:
                fields, payload, stated = parse(gzip.decompress(data[offset - begin : offset - begin + length]))
                digest, kind = fields["WARC-Payload-Digest"].removeprefix("sha1:"), fields["WARC-Type"]
                if kind == "response" and (digest != payload_digest(payload) or stated != len(payload)):
                    raise ValueError(f"record at {offset} doesn't match its digest")
                ids = [int(x) if (x := fields.get(k)) is not None else None for k in ("X-Page-Id", "X-Refers-To-Page-Id")]
                rows.append((ids[0], fields.get("WARC-Target-URI"), stated, digest, kind, ids[1], payload if kind == "response" else None))
            yield _batch(rows, READ)

    return near.mapInArrow(run, READ)


QUERY = "op7_indexed_warc"


def query(spark, sf_dir):
    folder = f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    index = write(spark.read.parquet(f"{sf_dir}/pages.parquet"), folder)
    return read(index, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
