"""WARC archives: a writer of whole-file gzip streams, their normaliser to one gzip member a record, a reader by offset.

The writer gives each page a record: response, or revisit of the response with the same payload. The
normaliser inflates a whole-file stream once, in pieces, and rewrites each record as a gzip member of
its own, with a sidecar index of (offset, length, id, type) in JSON lines. The reader seeks to each
member by that index. Each of the three steps is a job of its own whose manifest of files is written
to the shared folder; a file's name holds the attempt that wrote it and only files of finished
attempts reach the manifest, so retried tasks and lost executors leave no wrong records.

Defined cases: null html is an empty payload; null ids are the least; of rows that repeat id and
payload one is the response and the others revisit it; null urls are written as empty.
"""

from __future__ import annotations

import base64
import json
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, open_fs, scratch, table

#: Fixed values of the archive format.
VERSION = "WARC/1.1"
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
GZIP = 31
_PIECE = 1 << 20


def record(page_id, url, payload: bytes, sha1_hex: str, refers_to=None, revisit: bool = False, size: int | None = None) -> bytes:
    """One WARC record. A revisit has the HTTP head of the full response, of `size` bytes, and no payload."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload) if size is None else size}\r\n\r\n".encode()
    body = http if revisit else http + payload
    head = [VERSION, f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {' '.join((url or '').split())}", f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(sha1_hex)).decode()}"]
    if revisit:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse_head(raw: bytes) -> dict[str, str]:
    lines = raw.decode("utf-8", "replace").split("\r\n")
    return {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}


def split_records(pieces: Iterator[bytes]) -> Iterator[bytes]:
    """Whole records (with the closing blank lines) from inflated pieces of any length."""
    held = bytearray()
    end = need = 0
    for piece in pieces:
        held += piece
        while True:
            if not need:
                end = held.find(b"\r\n\r\n")
                if end < 0:
                    break
                need = end + 4 + int(parse_head(bytes(held[:end]))["content-length"]) + 4
            if len(held) < need:
                break
            yield bytes(held[:need])
            del held[:need]
            need = 0
    if held.strip():
        raise ValueError("the archive ends inside a record")


def inflate(source) -> Iterator[bytes]:
    """Inflated pieces of a gzip stream of any number of members."""
    z = zlib.decompressobj(GZIP)
    while raw := source.read(_PIECE):
        while raw:
            if out := z.decompress(raw, 4 * _PIECE):
                yield out
            raw = z.unconsumed_tail
            if z.eof:
                raw, z = z.unused_data, zlib.decompressobj(GZIP)
    if tail := z.flush():
        yield tail


MANIFEST = "path string, records long, bytes long"
_MANIFEST = pa.schema([("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())])


def _told(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_MANIFEST)], schema=_MANIFEST)


def write_monolithic(rows: DataFrame, folder: str, roll: int = 256 << 20) -> DataFrame:
    """Rows (page_id, url, html, hex, size, revisit, refers_to) as whole-file gzip archives; the manifest of files."""

    def run(batches):
        at = TaskContext.get()
        fs, root = open_fs(folder)
        fs.create_dir(root, recursive=True)
        out, told, files = None, [0, 0], 0
        for batch in batches:
            for page, url, html, digest, size, revisit, refers in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    path = f"{root}/part-{at.partitionId():06d}-{at.taskAttemptId()}-{files}.warc.gz"
                    out, z, told, files = fs.open_output_stream(path, compression=None), zlib.compressobj(1, zlib.DEFLATED, GZIP), [0, 0], files + 1
                raw = record(page, url, (html or "").encode("utf-8", "surrogatepass"), digest, refers, revisit, size)
                out.write(z.compress(raw))
                told[0] += 1
                told[1] += len(raw)
                if told[1] >= roll:
                    out.write(z.flush())
                    out.close()
                    out = None
                    yield _told([(path, *told)])
        if out is not None:
            out.write(z.flush())
            out.close()
            yield _told([(path, *told)])

    return cut(rows.select("page_id", "url", "html", "hex", "size", "revisit", "refers_to").mapInArrow(run, MANIFEST), "manifest")


def _spread(manifest: DataFrame) -> DataFrame:
    return manifest.repartition(max(1, manifest.count()))


def normalise(manifest: DataFrame, folder: str, level: int = 1) -> DataFrame:
    """Archives of any gzip layout rewritten with a member for each record, and a sidecar index `<path>.idx`."""

    def run(batches):
        at = TaskContext.get()
        fs, root = open_fs(folder)
        fs.create_dir(root, recursive=True)
        for batch in batches:
            for source in batch.column(0).to_pylist():
                path = f"{root}/{source.rpartition('/')[2].removesuffix('.warc.gz')}-n{at.taskAttemptId()}.warc.gz"
                offset = count = 0
                with fs.open_input_stream(source, compression=None) as src, fs.open_output_stream(path, compression=None) as out, fs.open_output_stream(path + ".idx") as index:
                    for raw in split_records(inflate(src)):
                        z = zlib.compressobj(level, zlib.DEFLATED, GZIP)
                        member = z.compress(raw) + z.flush()
                        out.write(member)
                        head = parse_head(raw[: raw.find(b"\r\n\r\n")])
                        index.write(json.dumps({"offset": offset, "length": len(member), "id": head.get("warc-record-id"), "type": head.get("warc-type")}).encode() + b"\n")
                        offset, count = offset + len(member), count + 1
                yield _told([(path, count, offset)])

    return cut(_spread(manifest).mapInArrow(run, MANIFEST), "manifest")


RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def read_archives(manifest: DataFrame, payloads: bool = True) -> DataFrame:
    """A row for each record, read member by member through the sidecar indexes."""
    schema = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])

    def page(uri):
        text = (uri or "").removeprefix("<urn:page:").removesuffix(">")
        return int(text) if text not in ("", "None") else None

    def read(raw):
        head_end = raw.find(b"\r\n\r\n")
        head = parse_head(raw[:head_end])
        body = raw[head_end + 4 : -4]
        http_end = body.find(b"\r\n\r\n")
        size = int(parse_head(body[:http_end])["content-length"])
        full = body[http_end + 4 :]
        if head["warc-type"] == "response" and len(full) != size:
            raise ValueError("a response is cut short")
        return page(head["warc-record-id"]), size, head["warc-payload-digest"].removeprefix("sha1:"), head["warc-type"], page(head.get("warc-refers-to")), full if payloads else None

    def run(batches):
        for batch in batches:
            for path in batch.column(0).to_pylist():
                fs, path = open_fs(path)
                with fs.open_input_file(path) as src, fs.open_input_stream(path + ".idx") as index:
                    rows, held = [], 0
                    for line in index.read().splitlines():
                        entry = json.loads(line)
                        src.seek(entry["offset"])
                        rows.append(read(zlib.decompress(src.read(entry["length"]), GZIP)))
                        held += rows[-1][1]
                        if len(rows) >= 5000 or held > 16 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                            rows, held = [], 0
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return _spread(manifest).mapInArrow(run, RECORDS)


def classify(pages: DataFrame, least: int = 0) -> DataFrame:
    """Each page with its payload's SHA-1 and size, and whether it revisits the page of the largest id with that payload.

    The table of leaders has a row for each payload, combined before its shuffle; the join splits a hot
    payload's rows at run time. Rows are told apart by their content only: where a leading row is there
    several times, one copy is the response and the table of leaders gives the others.
    """
    body = F.coalesce("html", F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.sha1(body.cast("binary")).alias("hex"), F.octet_length(body).cast("long").alias("size"))
    leaders = rows.groupBy("hex", "size", "page_id", "url").agg(F.count("*").alias("n")).groupBy("hex", "size").agg(F.max(F.struct("page_id", "url", "n")).alias("first"))
    leaders = cut(leaders, "leaders")
    joined = rows.join(leaders.drop("size"), "hex")
    top = F.col("page_id").eqNullSafe(F.col("first.page_id")) & F.col("url").eqNullSafe(F.col("first.url"))
    again = ~top & (F.col("size") >= least)
    columns = ["page_id", "url", "html", "hex", "size", again.alias("revisit"), F.when(again, F.col("first.page_id")).alias("refers_to")]
    repeats = leaders.where(F.col("first.n") > 1).where(F.col("size") >= least)
    if not repeats.limit(1).count():
        return joined.select(*columns)
    several = top & (F.col("first.n") > 1) & (F.col("size") >= least)
    copies = repeats.withColumn("copy", F.explode(F.sequence(F.lit(2).cast("bigint"), F.col("first.n")))).select(F.col("first.page_id").alias("page_id"), F.col("first.url").alias("url"), F.lit(None).cast("string").alias("html"), "hex", "size", F.lit(True).alias("revisit"), F.col("first.page_id").alias("refers_to"))
    return joined.where(~several).select(*columns).unionByName(joined.where(several).select(*columns).dropDuplicates(["hex"])).unionByName(copies)


def archive(pages: DataFrame, least: int = 0) -> DataFrame:
    """Write pages, normalise the archives; the manifest of the normalised files."""
    folder = scratch(pages.sparkSession, "warc")
    return normalise(write_monolithic(classify(pages, least), f"{folder}/whole"), f"{folder}/members")


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_archives(archive(table(spark, sf_dir, "pages")), payloads=False).drop("payload")


OP2_SQL = """
WITH p AS (
  SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS h FROM pages
), lead AS (
  SELECT h, max(page_id) AS first_id FROM p GROUP BY h
), alphabet AS (SELECT 'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567' AS a)
SELECT p.page_id,
       CAST(strlen(p.body) AS BIGINT) AS payload_bytes,
       array_to_string(list_transform(range(0, 32), lambda i:
         substr(a, 1 + CAST((CAST('0x' || substr(p.h, 1 + 5 * (i // 4), 5) AS BIGINT)
                             >> (15 - 5 * (i % 4))) & 31 AS BIGINT), 1)), '') AS payload_digest,
       CASE WHEN p.page_id = lead.first_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN p.page_id = lead.first_id THEN NULL ELSE lead.first_id END AS refers_to
FROM p JOIN lead USING (h), alphabet
"""
