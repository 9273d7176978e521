"""WARC archives: a deduplicating writer, and a splittable reader of gzip members.

Every record is a gzip member of its own. The reader's tasks take byte ranges:
a task looks for the gzip magic in its range, and a candidate is a record only
if its decoded start is a WARC version line. From a record on, members follow
one another, so the next one begins where the last ended; after damage the
search for the magic resumes. A task owns the records that start inside its
range, and reads on past its end to finish the last one. Archives written here
hold nothing but records, so a record that is missing or broken is an error
(unless ``strict`` is off): each range checks that its records follow each
other, and the head of what comes after its last one.

A payload of at least ``MIN_REVISIT`` bytes is stored once: the record with
the largest page id is the response, and the others are revisits that carry
the payload's digest and length and refer to it.

Archives go to the shared folder under names of their task attempt. A written
manifest lists what committed tasks wrote, so that files of lost attempts are
never read.

Defined cases: a null html is an empty payload; a null url is an empty target;
a null page id is kept as null, and is a response unless a known id has the
same payload; rows that share the largest id are all responses; an empty table
gives no archive and no rows.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from basketgrove.llm.shared import file_system, folder, materialise

MIN_REVISIT = 1000
RANGE_BYTES = 16 << 20
ARCHIVE_BYTES = 1 << 30
#: Digests of repeated payloads that may be broadcast, about 20 MB.
BROADCAST_ROWS = 200_000
MAGIC, VERSION = b"\x1f\x8b\x08", b"WARC/1."
#: A field of our own, beside those of the format.
AS_WRITTEN = "Basketgrove-Target"
# The revisit profile of the public format.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def encode(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, level: int = 6) -> bytes:
    """One record as a gzip member. A revisit keeps the response's HTTP head only."""
    digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    target = quote(url or "", safe=";/?:@&=+$,#%~!*()")
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{page_id}>", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest}"]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    if target != (url or ""):  # a target as it was, which a header line can't hold
        head.append(f"{AS_WRITTEN}: {base64.b64encode(url.encode()).decode()}")
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    c = zlib.compressobj(level, zlib.DEFLATED, 31)
    return c.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n") + c.flush()


def decode(record: bytes) -> dict:
    """Fields, HTTP head and payload of a record's bytes."""
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    sizes = [x.partition(b":")[2] for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")]
    return {"fields": fields, "payload": payload, "payload_bytes": int(sizes[0]) if sizes else len(payload)}


def _number(urn: str) -> int | None:
    value = urn.strip("<>").rpartition(":")[2]
    return None if value in ("None", "") else int(value)


MANIFEST = T.StructType([T.StructField("path", T.StringType()), T.StructField("n_bytes", T.LongType()), T.StructField("n_records", T.LongType())])


def write(pages: DataFrame, path: str | None = None, min_revisit: int = MIN_REVISIT, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Archive rows (page_id, url, html) below ``path``; returns the manifest of committed files."""
    place = path or folder(pages.sparkSession)
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", F.coalesce("html", F.lit("")).cast("binary").alias("payload")).withColumn("sha", F.sha1("payload")).drop("payload")
    large = rows.filter(F.octet_length("html") >= min_revisit)
    copies = large.groupBy("sha").agg(F.max("page_id").alias("kept_id"), F.count("*").alias("n")).filter("n > 1 and kept_id is not null").select("sha", "kept_id")
    copies = materialise(copies)
    few = copies.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    known = rows.join(F.broadcast(copies) if few else copies, "sha", "left")
    refers = F.when(F.col("page_id").eqNullSafe(F.col("kept_id")), F.lit(None)).otherwise(F.col("kept_id"))

    def run(batches):
        context = TaskContext.get()
        system, root = file_system(place)
        system.create_dir(root, recursive=True)
        n = size = records = 0
        out, name = None, ""
        for batch in batches:
            for page, url, html, to in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html", "refers"))):
                if out is None:
                    name = f"{root}/part-{context.partitionId():06d}-{context.taskAttemptId()}-{n}.warc.gz"
                    out, size, records, n = system.open_output_stream(name, compression=None), 0, 0, n + 1
                member = encode(page, url, (html or "").encode(), to)
                out.write(member)
                size, records = size + len(member), records + 1
                if size >= archive_bytes:
                    out.close()
                    out = None
                    yield pa.RecordBatch.from_pydict({"path": [name.rpartition("/")[2]], "n_bytes": [size], "n_records": [records]})
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pydict({"path": [name.rpartition("/")[2]], "n_bytes": [size], "n_records": [records]})

    written = known.select("page_id", "url", "html", refers.alias("refers")).mapInArrow(run, MANIFEST)
    return materialise(written.withColumn("path", F.concat(F.lit(place + "/"), "path")))


class Damage(ValueError):
    """Bytes of an archive that should be a record and are not."""


def members(source, size: int, start: int, end: int, block: int = 1 << 20, strict: bool = False) -> Iterator[tuple[int, bytes]]:
    """(offset, decoded bytes) of the WARC members that start in start .. end of an open file. ``strict`` says
    that the file holds nothing else, and raises Damage where a range ends or goes on with anything but a member:
    a broken head is seen by the range that the member before it belongs to, a broken body by its own."""
    at, follows = start, start == 0
    while at < end:
        source.seek(at)
        found, is_head = _member(source, block)
        if found is not None:
            used, data = found
            yield at, data
            at, follows = at + used, True
            continue
        if strict and (follows or is_head):
            raise Damage(f"no whole record at byte {at}")
        at, follows = at + 1, False
        while at < end:  # the next candidate
            source.seek(at)
            window = source.read(min(block, end - at) + len(MAGIC) - 1)
            k = window.find(MAGIC)
            if k >= 0:
                at += k
                break
            at += max(1, len(window) - len(MAGIC) + 1)
            if len(window) < len(MAGIC):
                break
    if strict and follows and at < size:
        source.seek(at)
        if not _member(source, block, head_only=True)[1]:
            raise Damage(f"no record at byte {at}")


def _member(source, block: int, head_only: bool = False) -> tuple[tuple[int, bytes] | None, bool]:
    """The member at the file's place (bytes used and decoded, none if it is not whole), and whether its head
    is that of a WARC record."""
    d = zlib.decompressobj(31)
    out, used = [], 0
    checked = False
    while not d.eof:
        raw = source.read(block if checked else 4096)
        if not raw or (not used and raw[: len(MAGIC)] != MAGIC):
            return None, checked
        try:
            out.append(d.decompress(raw))
        except zlib.error:
            return None, checked
        used += len(raw) - len(d.unused_data)
        if not checked and sum(map(len, out)) >= len(VERSION):
            if not b"".join(out).startswith(VERSION):
                return None, False
            checked = True
            if head_only:
                break
    data = b"".join(out)
    return ((used, data), True) if data.startswith(VERSION) else (None, False)


RECORD = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("url", T.StringType()), T.StructField("record_type", T.StringType()), T.StructField("payload_bytes", T.LongType()), T.StructField("payload_digest", T.StringType()), T.StructField("refers_to", T.LongType()), T.StructField("payload", T.BinaryType())])


def read(spark: SparkSession, manifest: DataFrame, with_payload: bool = True, range_bytes: int = RANGE_BYTES, strict: bool = True) -> DataFrame:
    """Records of the archives (path, n_bytes) in ``manifest``, by ranges of ``range_bytes``. A lost or broken
    record raises Damage; without ``strict`` it is passed over, as in archives that hold other members too."""
    ranges = manifest.select("path", "n_bytes", F.explode(F.sequence(F.lit(0), F.greatest(F.col("n_bytes") - 1, F.lit(0)), F.lit(range_bytes))).alias("start"))
    n = max(spark.sparkContext.defaultParallelism, 1 + (manifest.agg(F.sum("n_bytes")).first()[0] or 0) // range_bytes)
    schema = RECORD if with_payload else T.StructType(RECORD.fields[:-1])

    def run(batches):
        for batch in batches:
            for path, size, start in zip(*(batch.column(c).to_pylist() for c in ("path", "n_bytes", "start"))):
                system, name = file_system(path)
                rows: list[tuple] = []
                with system.open_input_file(name) as source:
                    held = 0
                    for _, data in members(source, size, start, min(start + range_bytes, size), strict=strict):
                        x = decode(data)
                        f = x["fields"]
                        stated = base64.b32decode(f["warc-payload-digest"].partition(":")[2]).hex()
                        digest = hashlib.sha1(x["payload"]).hexdigest() if f["warc-type"] == "response" else stated
                        if digest != stated:
                            raise ValueError(f"payload of {f['warc-record-id']} differs from its digest")
                        rows.append((_number(f["warc-record-id"]), base64.b64decode(f[AS_WRITTEN.lower()]).decode() if AS_WRITTEN.lower() in f else f["warc-target-uri"], f["warc-type"], x["payload_bytes"], digest, _number(f["warc-refers-to"]) if "warc-refers-to" in f else None, x["payload"]))
                        held += len(x["payload"])
                        if held > 8 << 20 or len(rows) >= 2000:
                            yield _records(rows, schema)
                            rows, held = [], 0
                if rows:
                    yield _records(rows, schema)

    return ranges.repartition(int(n)).mapInArrow(run, schema)


def _records(rows: list[tuple], schema: T.StructType) -> pa.RecordBatch:
    types = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], types[k]) for k in range(len(schema.fields))], names=schema.names)
