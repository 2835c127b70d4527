"""WARC archives, index first.

Each task writes its records to an archive of its own, every record a gzip member, and returns the record's place:
archive, offset, length, URL and digest. Only the index is ever searched or joined; the selected places are sorted and
read in runs of neighbouring bytes.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
import zlib

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable, shared_dir

#: Payloads of fewer bytes are never replaced by a reference.
LEAST = 100
#: An archive is closed at this size; ranges of one read are this long at most unless a record is longer, and may skip so many bytes.
ARCHIVE, READ, GAP = 256 << 20, 4 << 20, 64 << 10
LEVEL = 3
#: Compressed bytes that a task reads at least, unless that makes too many tasks.
TASK, MOST_TASKS = 4 << 20, 100_000
BROADCAST_ROWS = 500_000
INDEX = "page_id long, url string, archive string, offset long, length long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def record(page_id, url: str | None, payload: bytes, digest: str, refers_to: int | None, refers_url: str | None) -> bytes:
    """One record as bytes. A revisit names what it repeats and holds no payload."""
    # a URL is one header line, whatever it holds
    line = lambda s: (s or "").replace("\r", "%0D").replace("\n", "%0A")
    body = payload if refers_to is None else b""
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, str(page_id))}>",
        f"WARC-Target-URI: {line(url)}",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"WARC-Page-ID: {'' if page_id is None else page_id}",
        f"WARC-Payload-Length: {len(payload)}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, str(refers_to))}>", f"WARC-Refers-To-Page-ID: {refers_to}", f"WARC-Refers-To-Target-URI: {line(refers_url)}"]
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode("utf-8", "replace") + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """(headers, block) of one uncompressed record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    headers = dict(x.split(": ", 1) for x in (y if ": " in y else y.rstrip(":") + ": " for y in lines[1:]))
    block = rest[: int(headers["Content-Length"])]
    if rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("a record's length is wrong")
    return headers, block


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    """The file system of a URI or absolute path, and the path in it."""
    return fs.FileSystem.from_uri(f"file://{uri.removeprefix('file:')}" if uri.startswith("file:/") and not uri.startswith("file://") else uri)


def _writer(folder: str, level: int):
    def run(batches):
        where, base = opened(folder)
        where.create_dir(base, recursive=True)
        out, name, size = None, "", 0
        for b in batches:
            rows = []
            for page_id, url, html, digest, refers, refers_url in zip(*(c.to_pylist() for c in b.columns)):
                payload = (html or "").encode("utf-8", "replace")
                member = gzip.compress(record(page_id, url, payload, digest, refers, refers_url), level, mtime=0)
                if out is None or size + len(member) > ARCHIVE:
                    if out is not None:
                        out.close()
                    # a repeated attempt writes an archive of its own; the index names those of the attempts that count
                    name, size = f"{uuid.uuid4().hex}.warc.gz", 0
                    out = where.open_output_stream(f"{base}/{name}", compression=None)
                out.write(member)
                rows.append((page_id, url, f"{folder}/{name}", size, len(member), len(payload), digest, "response" if refers is None else "revisit", refers))
                size += len(member)
            yield pa.record_batch([pa.array(x, t) for x, t in zip(zip(*rows), _TYPES)], _NAMES) if rows else pa.record_batch([pa.array([], t) for t in _TYPES], _NAMES)
        if out is not None:
            out.close()

    return run


_NAMES = [x.split()[0] for x in INDEX.split(", ")]
_TYPES = [{"long": pa.int64(), "string": pa.string()}[x.split()[1]] for x in INDEX.split(", ")]


def write_archives(spark: SparkSession, pages: DataFrame, folder: str, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least: int = LEAST, level: int = LEVEL) -> DataFrame:
    """Writes a record per page to archives under folder and returns the index, itself a written table.

    Of pages with equal payloads of at least `least` bytes, that with the smallest id is a response and the others
    are revisits of it; a null id never wins against another. Null html is an empty payload. Repeated rows of the
    winning id are all responses. Extra columns are ignored; an empty table gives an empty index.
    """
    text = F.coalesce(F.col(html_col), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"), F.sha2(text.cast("binary"), 256).alias("digest"), F.octet_length(text).alias("n"))
    # only digests of several pages are looked up: few rows in most crawls, shuffled if not
    equal = rows.where(f"n >= {least}").groupBy("digest").agg(F.min(F.struct(F.col("page_id").isNull().alias("no"), "page_id", "url")).alias("first"), F.count("*").alias("copies")).where("copies > 1")
    equal = durable(spark, equal.select("digest", F.col("first.page_id").alias("first_id"), F.col("first.url").alias("first_url")), "equal")
    if equal.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        equal = F.broadcast(equal)
    tagged = rows.join(equal, "digest", "left").withColumn("refers", F.expr("if(first_id is not null and not page_id <=> first_id, first_id, null)"))
    tagged = tagged.select("page_id", "url", "html", "digest", "refers", F.expr("if(refers is null, null, first_url)").alias("refers_url"))
    return durable(spark, tagged.mapInArrow(_writer(folder, level), INDEX), "index")


def ranges(places: list[tuple[int, int]]) -> list[tuple[int, int, list[int]]]:
    """Sorted (offset, length) places as few reads: (start, end, indexes of the places inside)."""
    out: list[tuple[int, int, list[int]]] = []
    for i, (offset, length) in enumerate(places):
        if out and offset - out[-1][1] <= GAP and offset + length - out[-1][0] <= READ:
            start, end, inside = out[-1]
            inside.append(i)
            out[-1] = (start, max(end, offset + length), inside)
        else:
            out.append((offset, offset + length, [i]))
    return out


def _reader(batches):
    held: dict = {}
    for b in batches:
        cols = [c.to_pylist() for c in b.columns]
        at = 0
        while at < len(cols[0]):  # rows are sorted by archive and offset
            end = at
            while end < len(cols[0]) and cols[0][end] == cols[0][at]:
                end += 1
            archive = cols[0][at]
            if archive not in held:
                for f in held.values():
                    f.close()
                where, path = opened(archive)
                held = {archive: where.open_input_file(path)}
            rows = []
            for start, stop, inside in ranges(list(zip(cols[1][at:end], cols[2][at:end]))):
                block = memoryview(held[archive].read_at(stop - start, start))
                for i in inside:
                    offset, length = cols[1][at + i] - start, cols[2][at + i]
                    headers, payload = parse(zlib.decompress(block[offset : offset + length], 31))
                    kind, digest = headers["WARC-Type"], headers["WARC-Payload-Digest"].removeprefix("sha256:")
                    if kind == "response" and hashlib.sha256(payload).hexdigest() != digest:
                        raise ValueError(f"{archive} at {offset + start}: the payload doesn't match its digest")
                    page, refers = headers["WARC-Page-ID"], headers.get("WARC-Refers-To-Page-ID")
                    rows.append((int(page) if page else None, headers["WARC-Target-URI"], int(headers["WARC-Payload-Length"]), digest, kind, int(refers) if refers else None, payload if kind == "response" else None))
                    if len(rows) >= 500:
                        yield records(rows)
                        rows = []
            if rows:
                yield records(rows)
            at = end


_RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def records(rows: list[tuple]) -> pa.RecordBatch:
    types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
    return pa.record_batch([pa.array(x, t) for x, t in zip(zip(*rows), types)], [x.split()[0] for x in _RECORD.split(", ")])


def read_records(spark: SparkSession, index: DataFrame) -> DataFrame:
    """The records of the given index rows (any subset): headers and, for responses, the payload, its digest checked."""
    places = index.select("archive", "offset", "length")
    # the index is small, but each of its rows stands for bytes of an archive: as many tasks as those ask for
    total = places.agg(F.sum("length")).first()[0] or 0
    tasks = max(1, -(-total // max(TASK, -(-total // MOST_TASKS))))
    # by slices of an archive, so that one large archive is read by several tasks
    dealt = places.repartition(tasks, "archive", F.expr(f"offset div {TASK}")).sortWithinPartitions("archive", "offset")
    return dealt.mapInArrow(_reader, _RECORD)


def archive_folder(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
