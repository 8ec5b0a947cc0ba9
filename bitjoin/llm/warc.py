"""WARC archives: writing with segmented records, and reading back with segments put together in Spark.

A record longer than ``segment_bytes`` is cut: the first segment keeps the record's own id and type, the others
are continuation records that name it as their origin.  Bodies of responses are framed as HTTP with chunked
transfer encoding.  Reading groups segments by origin, orders them by number, checks the total length and takes
the chunked framing off.  A record's name holds a digest of its row, so rows that share a page_id stay apart.  Every task attempt writes files of its own; the manifest lists those of ended tasks.

Edge cases: null and empty pages are empty payloads; equal small payloads are responses each; of equal large
ones that with the least page_id is the response; a record with a missing, repeated or unending segment raises
an error that names it; rows that repeat a page_id are records of their own, and equal rows too; a page with a
null page_id is a response that nothing refers to.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid

import pandas as pd
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.llm.shared import keep, scratch_path, ship

PARTS = "origin string, number int, last boolean, total long, kind string, refers string, digest string, page string, page_id long, body binary"
#: Fixed values of the format.
VERSION = b"WARC/1.1"
PAGE = "X-Page-ID"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def chunked(payload: bytes, size: int = 4096) -> bytes:
    """Chunked transfer framing of a payload."""
    parts = [b"%x\r\n%b\r\n" % (len(payload[i : i + size]), payload[i : i + size]) for i in range(0, len(payload), size)]
    return b"".join(parts) + b"0\r\n\r\n"


def dechunked(body: bytes) -> bytes:
    """The payload of a chunked body; extensions and trailers are passed over."""
    out, at = [], 0
    while True:
        end = body.index(b"\r\n", at)
        size = int(body[at:end].split(b";")[0], 16)
        at = end + 2
        if not size:
            return b"".join(out)
        if body[at + size : at + size + 2] != b"\r\n":
            raise ValueError("a chunk does not end where its size says")
        out.append(body[at : at + size])
        at += size + 2


def record(fields: dict[str, object], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in fields.items() if v is not None)
    return VERSION + b"\r\n" + head.encode() + b"Content-Length: %d\r\n\r\n" % len(block) + block + b"\r\n\r\n"


def record_name(page: int | None, mark: str) -> str:
    return f"<urn:page:{'none' if page is None else page}:{mark}>"


def page_records(page: int | None, mark: str, url: str | None, payload: bytes, digest: str, refers: tuple[int, str] | None, segment_bytes: int):
    """The records of one page: (fields, block) of each segment; ``mark`` tells rows apart that share a page_id."""
    name = record_name(page, mark)
    common = {"WARC-Target-URI": (url or "").replace("\r", "%0D").replace("\n", "%0A") or None, "WARC-Date": "2024-01-01T00:00:00Z", "WARC-Payload-Digest": f"sha256:{digest}", "Content-Type": "application/http; msgtype=response", PAGE: page}
    if refers is not None:
        block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
        return [({"WARC-Type": "revisit", "WARC-Record-ID": name, "WARC-Refers-To": record_name(*refers), "WARC-Profile": PROFILE, **common}, block)]
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    pieces = [block[i : i + segment_bytes] for i in range(0, len(block), segment_bytes)]
    if len(pieces) == 1:
        return [({"WARC-Type": "response", "WARC-Record-ID": name, **common}, block)]
    out = [({"WARC-Type": "response", "WARC-Record-ID": name, "WARC-Segment-Number": 1, **common}, pieces[0])]
    for i, piece in enumerate(pieces[1:], 2):
        total = len(block) if i == len(pieces) else None
        out.append(({"WARC-Type": "continuation", "WARC-Record-ID": f"{name[:-1]}:segment:{i}>", "WARC-Segment-Origin-ID": name, "WARC-Segment-Number": i, "WARC-Segment-Total-Length": total, "WARC-Date": common["WARC-Date"]}, piece))
    return out


def _writer(folder: str, segment_bytes: int, file_bytes: int):
    def run(batches):
        part, attempt, number, out, held, uri = TaskContext.get().partitionId(), uuid.uuid4().hex[:12], 0, None, 0, ""
        system, top = pafs.FileSystem.from_uri(folder)
        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("page_id", "mark", "url", "html", "digest", "first")]
            for page, mark, url, html, digest, first in zip(*columns, strict=True):
                refers = None if first is None else (first["page_id"], first["mark"])
                for fields, block in page_records(page, mark, url, (html or "").encode(), digest, refers, segment_bytes):
                    if out is None:
                        name = f"part-{part:06d}-{number:04d}-{attempt}.warc.gz"
                        system.create_dir(top, recursive=True)
                        uri, out, held = f"{folder}/{name}", system.open_output_stream(f"{top}/{name}", compression=None), 0
                    member = gzip.compress(record(fields, block), 6, mtime=0)
                    out.write(member)
                    held += len(member)
                if held >= file_bytes:
                    out.close()
                    yield pa.RecordBatch.from_pydict({"uri": [uri], "bytes": pa.array([held], pa.int64())})
                    out, held, number = None, 0, number + 1
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pydict({"uri": [uri], "bytes": pa.array([held], pa.int64())})

    return run


def write_archives(pages: DataFrame, folder: str, segment_bytes: int = 16384, file_bytes: int = 256 << 20, least: int = 100) -> DataFrame:
    """Write one record a page, segmented where long; the manifest of the files."""
    ship(pages.sparkSession)
    payload = F.encode(F.coalesce("html", F.lit("")), "utf-8")
    digest = F.sha2(payload, 256)
    mark = F.substring(F.sha2(F.concat(F.coalesce("url", F.lit("")), F.lit("\n"), digest), 256), 1, 32)
    read = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", digest.alias("digest"), mark.alias("mark"), F.octet_length(payload).cast("long").alias("size"))
    large = read.filter((F.col("size") >= least) & F.col("page_id").isNotNull())
    equal = large.groupBy("digest").agg(F.min(F.struct("page_id", "mark")).alias("first"), F.count(F.lit(1)).alias("copies")).filter("copies > 1").drop("copies")
    again = (F.col("size") >= least) & (F.col("first.page_id") < F.col("page_id"))
    named = read.join(keep(equal, "equal"), "digest", "left").select("page_id", "mark", "url", "html", "digest", F.when(again, F.col("first")).alias("first"))
    return keep(named.mapInArrow(_writer(folder, segment_bytes, file_bytes), "uri string, bytes long"), "archives")


def parse(stream):
    """(fields, block) of every record of an archive, compressed by record or plain."""
    peek = stream.read(2)
    source = _Joined(peek, stream)
    if peek == b"\x1f\x8b":
        source = gzip.GzipFile(fileobj=source)
    while True:
        line = source.readline()
        while line in (b"\r\n", b"\n"):
            line = source.readline()
        if not line:
            return
        if not line.startswith(b"WARC/"):
            raise ValueError(f"no record starts with {line[:20]!r}")
        fields = {}
        while (line := source.readline()) not in (b"\r\n", b"\n", b""):
            name, _, value = line.decode("utf-8").partition(":")
            fields[name.strip().lower()] = value.strip()
        size = int(fields["content-length"])
        block = source.read(size)
        if len(block) != size:
            raise ValueError(f"record {fields.get('warc-record-id')} ends early")
        yield fields, block


class _Joined:
    """A stream whose first bytes were already read."""

    def __init__(self, head: bytes, rest) -> None:
        self.head, self.rest = head, rest

    def read(self, n: int = -1) -> bytes:
        if self.head:
            out, self.head = self.head, b""
            return out + self.rest.read(n - len(out) if n >= 0 else -1) if n < 0 or n > len(out) else self._back(out, n)
        return self.rest.read(n)

    def _back(self, out: bytes, n: int) -> bytes:
        self.head = out[n:]
        return out[:n]

    def readline(self) -> bytes:
        out = bytearray()
        while (one := self.read(1)) and one != b"\n":
            out += one
        return bytes(out + one)


def _segments(batches):
    rows = []
    held = 0
    for batch in batches:
        for uri in batch.column("uri").to_pylist():
            system, path = pafs.FileSystem.from_uri(uri)
            with system.open_input_stream(path, compression=None, buffer_size=1 << 20) as stream:
                for f, block in parse(stream):
                    kind = f["warc-type"]
                    number = int(f.get("warc-segment-number", 0))
                    total = f.get("warc-segment-total-length")
                    own = kind != "continuation"
                    rows.append((f["warc-record-id"] if own else f["warc-segment-origin-id"], number, total is not None, int(total) if total else len(block), kind, f.get("warc-refers-to"), f.get("warc-payload-digest"), f.get("warc-target-uri"), int(f[PAGE.lower()]) if PAGE.lower() in f else None, block))
                    held += len(block)
                    if held > 8 << 20:
                        yield _batch(rows)
                        rows, held = [], 0
    if rows:
        yield _batch(rows)


def _batch(rows) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int32(), pa.bool_(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.binary()]
    names = ["origin", "number", "last", "total", "kind", "refers", "digest", "page", "page_id", "body"]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def _assemble(group: pd.DataFrame) -> pd.DataFrame:
    """The whole records of one name from their segments; equal rows have written each segment as often as they are."""
    group = group.sort_values("number", kind="stable")
    name, seen = group["origin"].iloc[0], group["number"].tolist()
    copies = seen.count(1)
    single = group.drop_duplicates("number")
    if seen != sorted(list(range(1, len(single) + 1)) * copies) or not single["last"].iloc[-1]:
        raise ValueError(f"segments of {name} are missing or repeated: {seen}")
    if copies > 1 and any(len({bytes(b) for b in same}) > 1 for _, same in group.groupby("number")["body"]):
        raise ValueError(f"segments of {name} differ under one number")
    body = b"".join(bytes(b) for b in single["body"])
    if len(body) != int(single["total"].iloc[-1]):
        raise ValueError(f"{name} has {len(body)} bytes, its last segment says {int(single['total'].iloc[-1])}")
    head = single.iloc[[0] * copies].copy()
    head["body"] = pd.Series([body] * copies, index=head.index, dtype=object)
    head["page_id"] = head["page_id"].astype("Int64")
    return head


def read_archives(manifest: DataFrame) -> DataFrame:
    """Whole records: origin, kind, refers, digest, page (its address), page_id and the block with segments put together."""
    files = manifest.select("uri").repartition(max(1, manifest.count()), "uri")
    parts = keep(files.mapInArrow(_segments, PARTS), "segments")
    whole = parts.filter("number = 0")
    cut = parts.filter("number > 0").groupBy("origin").applyInPandas(_assemble, PARTS)
    return whole.unionByName(cut).select("origin", "kind", "refers", "digest", "page", "page_id", "body")


def _payloads(batches):
    for batch in batches:
        out = []
        columns = [batch.column(c).to_pylist() for c in ("origin", "kind", "refers", "digest", "page_id", "body")]
        for origin, kind, refers, digest, page, body in zip(*columns, strict=True):
            head, _, rest = body.partition(b"\r\n\r\n")
            fields = dict(line.lower().split(b": ", 1) for line in head.split(b"\r\n")[1:])
            if kind == "revisit":
                out.append((page, int(fields[b"content-length"]), digest.removeprefix("sha256:"), kind, _page(refers)))
                continue
            payload = dechunked(rest) if fields.get(b"transfer-encoding") == b"chunked" else rest
            found = hashlib.sha256(payload).hexdigest()
            if digest != f"sha256:{found}":
                raise ValueError(f"{origin} does not have the digest it names")
            out.append((page, len(payload), found, kind, None))
        if out:
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])


def _page(name: str) -> int:
    return int(name.strip("<>").split(":")[2])


def archive_and_read(pages: DataFrame, **options) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every page, from the archives."""
    manifest = write_archives(pages, scratch_path(pages.sparkSession, "warc"), **options)
    return read_archives(manifest).mapInArrow(_payloads, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")
