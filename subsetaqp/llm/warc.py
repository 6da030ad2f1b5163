"""WARC archives with an index first: offset, length, URL and digest per record, then coalesced range reads.

Equal payloads are found by digest on (page, digest, length) rows alone; only the few revisit rows join the pages. Every
task writes its pages in page_id order to one archive in the shared folder (under a task-attempt name, renamed when
whole), after a warcinfo record, and puts out one index row per record; the index is a table. Reading takes index rows, sorts them by file and
offset, merges neighbouring ranges up to a limit, fetches each merged range once and parses the records in it.

Defined cases: a null html is an empty payload; a null url writes no target URI and reads back as null; payloads under
``min_revisit`` bytes are responses; equal rows with the largest page_id are all responses; a null page_id is smaller
than any other and reads back as null; a url with control characters is written percent-encoded with its exact form
beside it, so it reads back as it was; rows that share a page_id lie in the order of digest and url, so a task that runs
again writes the same bytes; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._base import binaries, filesystem, work_dir, written

MIN_REVISIT = 1000
#: Ranges closer than GAP merge into one read of at most SPAN bytes.
GAP, SPAN = 64 << 10, 8 << 20
#: Payload bytes of one archive, about.
FILE_BYTES = 64 << 20
_CRLF = b"\r\n"
_CONTROL = re.compile(r"[\x00-\x1f\x7f]")


def _uri(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>"


def record(page_id: int | None, url: str | None, payload: bytes, sha1: str, refers_to: int | None = None, target: bool = False, date: str = "1970-01-01T00:00:00Z") -> bytes:
    """One gzip member with a WARC/1.1 response or revisit record; ``target`` says that ``refers_to`` is set."""
    digest = "sha1:" + base64.b32encode(bytes.fromhex(sha1)).decode()
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if target else 'response'}", f"WARC-Record-ID: {_uri(page_id)}", f"WARC-Date: {date}"]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if url is not None:
        head.append("WARC-Target-URI: " + _CONTROL.sub(lambda m: f"%{ord(m[0]):02X}", url))
        if _CONTROL.search(url):
            head.append("X-Url-Base64: " + base64.b64encode(url.encode()).decode())
    head.append(f"WARC-Payload-Digest: {digest}")
    if target:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {_uri(refers_to)}", f"X-Refers-To-Page-Id: {refers_to}"]
    else:
        block += payload
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    data = "\r\n".join(head).encode() + _CRLF * 2 + block + _CRLF * 2
    return gzip.compress(data, 1, mtime=0)


def info(name: str) -> bytes:
    """The first record of an archive."""
    block = f"software: segment archives\r\nformat: WARC File Format 1.1\r\nfilename: {name}\r\n".encode()
    head = ["WARC/1.1", "WARC-Type: warcinfo", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, name)}>", "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Filename: {name}", "Content-Type: application/warc-fields", f"Content-Length: {len(block)}"]
    return gzip.compress("\r\n".join(head).encode() + _CRLF * 2 + block + _CRLF * 2, 1, mtime=0)


def parse(member: bytes) -> dict:
    """Fields of one record: page_id, url, record_type, refers_to, payload_bytes, payload_digest and payload (None in revisits)."""
    data = gzip.decompress(member)
    head, _, rest = data.partition(_CRLF * 2)
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/1."):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(_CRLF * 2)
    size = next(int(x[15:]) for x in http.split(_CRLF) if x.lower().startswith(b"content-length:"))
    named = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    kind = fields["WARC-Type"]
    if kind == "response" and (len(payload) != size or hashlib.sha1(payload).hexdigest() != named):
        raise ValueError("payload differs from its digest")
    number = lambda k: int(fields[k]) if k in fields and fields[k] != "None" else None
    return {"page_id": number("X-Page-Id"), "url": base64.b64decode(fields["X-Url-Base64"]).decode() if "X-Url-Base64" in fields else fields.get("WARC-Target-URI"), "record_type": kind, "refers_to": number("X-Refers-To-Page-Id"), "payload_bytes": size, "payload_digest": named, "payload": payload if kind == "response" else None}


def revisits(pages: DataFrame, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """(page_id, sha1, refers_to) of the records that repeat the payload of a larger page_id."""
    own = pages.select("page_id", F.sha1(F.coalesce("html", F.lit("")).cast("binary")).alias("sha1"), F.octet_length("html").alias("n")).where(F.col("n") >= min_revisit)
    last = own.groupBy("sha1").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("k")).where("k > 1").drop("k")
    return own.join(last, "sha1").where("page_id is null and refers_to is not null or page_id < refers_to").select("page_id", "sha1", "refers_to").distinct()


def write(pages: DataFrame, folder: str, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """Writes archives below ``folder``; returns the index (file, offset, length, url, digest, page_id, record_type)."""
    pages = pages.select(F.col("page_id").cast("long"), "url", "html")
    again = written(revisits(pages, min_revisit).withColumnRenamed("sha1", "digest"), "revisits")
    rows = pages.withColumn("digest", F.sha1(F.coalesce("html", F.lit("")).cast("binary")))
    match = F.col("rows.page_id").eqNullSafe(F.col("again.page_id")) & (F.col("rows.digest") == F.col("again.digest"))
    rows = rows.alias("rows").join(again.alias("again"), match, "left").select("rows.*", "again.refers_to")
    parts = max(1, -(-(pages.agg(F.sum(F.octet_length("html"))).first()[0] or 0) // FILE_BYTES))

    def run(batches):
        fs, root = filesystem(folder)
        task = TaskContext.get()
        name = f"{root}/part-{task.partitionId():06d}.warc.gz"
        fs.create_dir(root)
        out, offset = None, 0
        for batch in batches:
            index: dict[str, list] = {k: [] for k in _INDEX.names}
            if out is None and batch.num_rows:
                out = fs.open_output_stream(f"{name}.{task.taskAttemptId()}")
                out.write(head := info(name.rsplit("/", 1)[1]))
                offset = len(head)
            cols = [batch[c].to_pylist() for c in ("page_id", "url", "digest", "refers_to")]
            for page, url, digest, refers, html in zip(*cols, binaries(batch["html"])):
                data = record(page, url, html or b"", digest, refers, refers is not None)
                out.write(data)
                kind = "response" if refers is None else "revisit"
                for k, v in zip(index, (f"{folder}/part-{task.partitionId():06d}.warc.gz", offset, len(data), url, digest, page, kind)):
                    index[k].append(v)
                offset += len(data)
            yield pa.RecordBatch.from_pydict(index, schema=_INDEX)
        if out:
            out.close()
            fs.move(f"{name}.{task.taskAttemptId()}", name)

    dealt = rows.repartition(int(parts), F.coalesce("page_id", F.lit(-1)), F.xxhash64("digest")).sortWithinPartitions("page_id", "digest", "url")
    return dealt.mapInArrow(run, "file string, offset long, length long, url string, digest string, page_id long, record_type string")


_INDEX = pa.schema([("file", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("url", pa.string()), ("digest", pa.string()), ("page_id", pa.int64()), ("record_type", pa.string())])


def ranges(places: list[tuple[str, int, int]]) -> Iterator[tuple[str, int, int, list[tuple[int, int]]]]:
    """(file, start, end, [(offset, length)]) of merged reads over sorted places."""
    now: tuple[str, int, int, list] | None = None
    for file, offset, length in places:
        if now and now[0] == file and offset - now[2] <= GAP and offset + length - now[1] <= SPAN:
            now = (file, now[1], max(now[2], offset + length), now[3])
            now[3].append((offset, length))
        else:
            if now:
                yield now
            now = (file, offset, offset + length, [(offset, length)])
    if now:
        yield now


def read(index: DataFrame, with_payload: bool = False) -> DataFrame:
    """The records that ``index`` names: page_id, url, record_type, refers_to, payload_bytes, payload_digest (payload)."""
    names = ["page_id", "url", "record_type", "refers_to", "payload_bytes", "payload_digest"] + ["payload"] * with_payload
    types = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.binary()]

    def run(batches):
        def places():
            for b in batches:
                yield from zip(b["file"].to_pylist(), b["offset"].to_pylist(), b["length"].to_pylist())

        open_now: tuple = (None, None)
        for file, start, end, parts in ranges(places()):
            if open_now[0] != file:
                fs, at = filesystem(file)
                if open_now[1]:
                    open_now[1].close()
                open_now = (file, fs.open_input_file(at))
            data = open_now[1].read_at(end - start, start)
            found = [parse(data[o - start : o - start + n]) for o, n in parts]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in found], t) for k, t in zip(names, types)], names=names)

    schema = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string" + ", payload binary" * with_payload
    n = max(1, -(-(index.agg(F.sum("length")).first()[0] or 0) // (FILE_BYTES // 4)))
    dealt = index.select("file", "offset", "length").repartitionByRange(int(n), "file", "offset").sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(run, schema)


def round_trip(pages: DataFrame, min_revisit: int = MIN_REVISIT) -> DataFrame:
    folder = work_dir(pages.sparkSession, "warc")
    index = written(write(pages, folder, min_revisit), "warc-index")
    return read(index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
