"""Web archives: writing captures, and assembling them from their records.

A capture is a request, a response (or a revisit of an equal payload) and a metadata record that name each
other through ``WARC-Concurrent-To``. Archives are gzip members, one per record. Reading them back gives one
row per record; transactions are assembled by grouping on the record that the others are concurrent to.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, scratch_path

_CRLF = b"\r\n"
RECORDS = "record_id string, kind string, target string, concurrent_to string, refers_to string, payload_digest string, payload_bytes long, page_id long, note string"


def digest(payload: bytes) -> str:
    """SHA-1 in upper-case base32."""
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(kind: str, page_id: int | None, payload_digest: str) -> str:
    """One id for captures of one page with one payload; another payload of the page is another capture."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'capture:{kind}:{page_id}:{payload_digest}')}>"


def _clean(value: str | None) -> str:
    return "".join(c if c >= " " else "%{:02X}".format(ord(c)) for c in value or "")


def record(kind: str, headers: list[tuple[str, str]], block: bytes) -> bytes:
    head = [f"WARC/1.1\r\nWARC-Type: {kind}"] + [f"{k}: {v}" for k, v in headers] + [f"Content-Length: {len(block)}"]
    raw = "\r\n".join(head).encode() + 2 * _CRLF + block + 2 * _CRLF
    packer = zlib.compressobj(1, zlib.DEFLATED, 31)
    return packer.compress(raw) + packer.flush()


def capture(page_id: int | None, url: str | None, html: str | None, refers_to: int | None) -> bytes:
    """The three records of one page; a revisit carries the response's headers but not its payload."""
    payload = (html or "").encode()
    own = digest(payload)
    kind = "response" if refers_to is None else "revisit"
    anchor, target = record_id("response", page_id, own), _clean(url)
    date = ("WARC-Date", "2020-01-01T00:00:00Z")
    ids = [("WARC-Target-URI", target), date]
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    main = [("WARC-Record-ID", anchor), *ids, ("WARC-Payload-Digest", f"sha1:{own}"), ("Content-Type", "application/http; msgtype=response")]
    if refers_to is not None:
        main += [("WARC-Refers-To", record_id("response", refers_to, own)), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    note = f"page-id: {'' if page_id is None else page_id}\r\n" + (f"refers-to-page: {refers_to}\r\n" if refers_to is not None else "")
    return b"".join([
        record("request", [("WARC-Record-ID", record_id("request", page_id, own)), *ids, ("WARC-Concurrent-To", anchor), ("Content-Type", "application/http; msgtype=request")], f"GET {target or '/'} HTTP/1.1\r\n\r\n".encode()),
        record(kind, main, http + (payload if refers_to is None else b"")),
        record("metadata", [("WARC-Record-ID", record_id("metadata", page_id, own)), *ids, ("WARC-Concurrent-To", anchor), ("Content-Type", "application/warc-fields")], note.encode()),
    ])


def parse(raw: bytes) -> dict:
    """One record -> its fields; the digest of a response is computed from what was read, and must be the stated one."""
    head, _, rest = raw.partition(2 * _CRLF)
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    out = {"record_id": fields.get("warc-record-id"), "kind": fields.get("warc-type"), "target": fields.get("warc-target-uri"), "concurrent_to": fields.get("warc-concurrent-to"), "refers_to": fields.get("warc-refers-to")}
    stated = fields.get("warc-payload-digest", "").removeprefix("sha1:") or None
    out |= {"payload_digest": stated, "payload_bytes": None, "page_id": None, "note": None}
    if out["kind"] in ("response", "revisit"):
        http, _, payload = block.partition(2 * _CRLF)
        if out["kind"] == "response":
            out["payload_bytes"] = len(payload)
            if digest(payload) != stated:
                raise ValueError(f"{out['record_id']}: the payload is not the one written")
        else:
            lengths = [x.partition(b":")[2] for x in http.split(_CRLF) if x.lower().startswith(b"content-length:")]
            out["payload_bytes"] = int(lengths[0]) if lengths else None
    elif out["kind"] == "metadata":
        note = dict(x.partition(": ")[::2] for x in block.decode().split("\r\n") if x)
        out["page_id"] = int(note["page-id"]) if note.get("page-id") else None
        out["note"] = note.get("refers-to-page")
    return out


def _open(root: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(root)


def _write(root: str, file_bytes: int):
    schema = pa.schema([("path", pa.string()), ("captures", pa.int64()), ("bytes", pa.int64())])

    def kernel(batches):
        filesystem, base = _open(root)
        filesystem.create_dir(base, recursive=True)
        part, piece = TaskContext.get().partitionId(), 0
        out, size, count, names = None, 0, 0, ("", "")

        def close():
            out.close()
            filesystem.move(*names)  # only whole archives get their name
            return pa.record_batch([[names[1]], [count], [size]], schema=schema)

        for batch in batches:
            for page_id, url, html, refers in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html", "refers_to"))):
                if out is None:
                    final = f"{base}/{part:06d}-{piece:05d}.warc.gz"
                    names = (f"{final}.{uuid.uuid4().hex}.tmp", final)
                    out, size, count = filesystem.open_output_stream(names[0], compression=None), 0, 0
                raw = capture(page_id, url, html, refers)
                out.write(raw)
                size, count = size + len(raw), count + 1
                if size >= file_bytes:
                    yield close()
                    out, piece = None, piece + 1
        if out is not None:
            yield close()

    return kernel


def _members(stream):
    """Decompressed gzip members of a stream, read in bounded chunks."""
    rest = b""
    while True:
        rest = rest or stream.read(1 << 20)
        if not rest:
            return
        d, parts = zlib.decompressobj(31), []
        while not d.eof:
            if not rest:
                rest = stream.read(1 << 20)
                if not rest:
                    raise ValueError("the archive breaks off")
            parts.append(d.decompress(rest))
            rest = d.unused_data
        yield b"".join(parts)


def _read(root: str):
    names = [x.split()[0] for x in RECORDS.split(", ")]
    types = [pa.int64() if x.endswith("long") else pa.string() for x in RECORDS.split(", ")]

    def kernel(batches):
        filesystem, _ = _open(root)

        def rows(held):
            return pa.record_batch([pa.array([r[n] for r in held], t) for n, t in zip(names, types)], names=names)

        for batch in batches:
            for path in batch.column("path").to_pylist():
                held = []
                with filesystem.open_input_stream(path, compression=None) as f:
                    for raw in _members(f):
                        held.append(parse(raw))
                        if len(held) == 3000:
                            yield rows(held)
                            held = []
                yield rows(held)

    return kernel


def write_archives(pages: DataFrame, smallest: int = 0, file_bytes: int = 1 << 28) -> tuple[str, DataFrame]:
    """Writes ``pages(page_id, url, html)`` -> the folder and its manifest ``path, captures, bytes`` (a row per archive).

    Digests decide which captures are revisits before any payload moves: payloads of at least ``smallest`` bytes
    equal to that of a smaller ``page_id`` are not stored again.
    """
    pages = pages.select("page_id", "url", "html")
    root = scratch_path(pages.sparkSession, "archives")
    body = F.coalesce("html", F.lit("")).cast("binary")
    keys = pages.select("page_id", F.sha1(body).alias("sha"), F.octet_length(body).alias("size")).where(F.col("size") >= smallest)
    first = keys.groupBy("sha", "size").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1").drop("n")
    later = (F.col("page_id").isNull() & F.col("refers_to").isNotNull()) | (F.col("page_id") > F.col("refers_to"))
    revisits = keys.join(first, ["sha", "size"]).where(later).select(F.col("page_id").alias("own"), F.col("sha").alias("of"), "refers_to").distinct()
    rows = pages.withColumn("sha", F.sha1(body)).join(revisits, F.col("page_id").eqNullSafe(F.col("own")) & (F.col("sha") == F.col("of")), "left")
    files = rows.select("page_id", "url", "html", "refers_to").mapInArrow(_write(root, file_bytes), "path string, captures long, bytes long")
    return root, materialize(files, "archive-manifest")


def read_records(root: str, manifest: DataFrame) -> DataFrame:
    """All records of the archives, one row each; a task reads one archive at a time."""
    return manifest.select("path").repartition(max(1, manifest.count())).mapInArrow(_read(root), RECORDS)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row per capture: ``capture_id, target, response, request, metadata``.

    A record belongs to the record it is concurrent to, else to itself. Captures whose response or revisit is
    missing have a null ``response``. A capture that was written several times is as many rows.
    """
    key = F.coalesce("concurrent_to", "record_id")
    pick = lambda on, *fields: F.min(F.when(on, F.struct(*fields)))
    main = F.col("kind").isin("response", "revisit")
    captures = records.groupBy(key.alias("capture_id"), "target").agg(
        F.greatest(F.count_if(main), F.lit(1)).cast("int").alias("copies"),
        pick(F.col("kind").isin("response", "revisit"), "record_id", "kind", "payload_digest", "payload_bytes", "refers_to").alias("response"),
        pick(F.col("kind") == "request", "record_id").alias("request"),
        pick(F.col("kind") == "metadata", "record_id", "page_id", F.col("note").alias("refers_to_page")).alias("metadata"),
    )
    return captures.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).drop("copy", "copies")


def archive_round_trip(pages: DataFrame, smallest: int = 0) -> DataFrame:
    """``pages`` written as archives, read back and assembled: ``page_id, payload_bytes, payload_digest, record_type,
    refers_to`` per page.

    One row per input row. A null html is an empty payload, a null url an empty target. Rows that share a ``page_id`` (a
    null one too) but not their payload are captures of their own; rows that repeat both are written, and come back, as
    often as they stand there, all of one type. A null ``page_id`` counts as larger than any other, and payloads that
    only pages without id have are responses. Other columns are ignored; an empty table gives an empty result.
    """
    captures = assemble(read_records(*write_archives(pages, smallest)))
    return captures.select(
        F.col("metadata.page_id").alias("page_id"),
        F.col("response.payload_bytes").alias("payload_bytes"),
        F.col("response.payload_digest").alias("payload_digest"),
        F.col("response.kind").alias("record_type"),
        F.col("metadata.refers_to_page").cast("long").alias("refers_to"),
    )
