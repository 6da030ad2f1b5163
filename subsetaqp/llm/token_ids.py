"""Token ids as files: tokenizing whole texts, writing coded blocks in doc_id order, reading them back.

Texts are dealt into ranges of doc_id, sorted inside each range, tokenized and written as one file a range in the
shared folder; a file is written under a task-attempt name and renamed when whole, so a retried or lost task leaves no
half file behind. ``mixing_coder`` codes the blocks. The manifest (file, number of ids) is a table, and a document's
place in the corpus is its place in the file plus the ids of the files before.

Units between which the tokenizer always cuts are tokenized once in a worker and remembered: it drops white space and
never joins across it, so a document's ids are its units' ids in a row.

Defined cases: a null or empty text has only the end id; null doc_ids come first; repeated rows are written each;
equal doc_ids keep no promised order among themselves; an empty table gives no rows.
"""

from __future__ import annotations

import io
import re
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import mixing_coder
from ._base import UnitTable, binaries, filesystem, weighted_sums, work_dir, written

#: Stored input bytes for one file of ids, about; of text where the input is no file.
FILE_BYTES = 16 << 20


#: Byte classes of the fast cut: 0 white space, 1 letters, 2 punctuation, 3 digits, 4 what the tokenizer must see itself.
_SPACE, _LETTER, _MARK, _DIGIT, _ODD = range(5)
_CLASS = np.full(256, _ODD, np.uint8)
_CLASS[[32, *range(9, 14)]] = _SPACE
_CLASS[[*range(97, 123)]] = _LETTER
_CLASS[[k for k in range(33, 127) if not chr(k).isalnum() and chr(k) != "'"]] = _MARK
_CLASS[48:58] = _DIGIT
#: Bytes of one array pass, and where a longer text may be cut.
PASS = 1 << 20


class ChunkEncoder:
    """ids of texts by a ``tokenizers`` file. What a worker has learned serves its later tasks.

    Texts are cut into pre-tokens (runs of letters, of punctuation, single digits) by array passes, and each different
    pre-token goes through the tokenizer once. A chunk between white space with anything but ASCII and Latin-1 letters,
    or with an apostrophe, is one unit that the tokenizer cuts; a text that may hold special tokens is encoded whole.
    Units are known by a 64-bit hash and their length.
    """

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.vocab = self.tokenizer.get_vocab_size(with_added_tokens=True)
        vocab = self.tokenizer.get_vocab(with_added_tokens=True)
        self.last = np.zeros(max(vocab.values()) + 1, bool)
        self.last[[k for t, k in vocab.items() if t.endswith("</w>")]] = True
        self.specials = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        # the fast cut serves only a tokenizer that cuts and lower-cases alike
        probes = ("Élan, vital!?", "a1b22 c_d", "strasse***&& #x", "ÀÉÜ ÿ")
        self.fast = all(self._plain(t) == [i for x in self._runs(t) for i in self._plain(x)] for t in probes)
        self.table = UnitTable()

    def _plain(self, text: str) -> list[int]:
        return self.tokenizer.encode(text, add_special_tokens=False).ids

    def _runs(self, text: str) -> list[str]:
        a, start, size, *_ = self._cut(text.encode())
        return [a[i : i + n].tobytes().decode() for i, n in zip(start.tolist(), size.tolist())]

    @staticmethod
    def _cut(text: bytes):
        """(bytes, starts, sizes, classes, hashes) of the units, lower-cased for A-Z and Latin-1."""
        a = np.frombuffer(text.lower(), np.uint8)
        kind = _CLASS[a]
        lead = np.flatnonzero(a[:-1] == 0xC3)
        if len(lead):
            a = a.copy()
            tail = a[lead + 1]
            fine = (tail != 0x97) & (tail != 0xB7)
            lead, tail = lead[fine], tail[fine]
            a[lead + 1] = np.where(tail <= 0x9E, tail + 0x20, tail)
            kind[lead] = kind[lead + 1] = _LETTER
        odd = np.flatnonzero(kind == _ODD)
        if len(odd):
            gap = np.flatnonzero(kind == _SPACE)
            k = np.unique(np.searchsorted(gap, odd))
            low = np.concatenate(([-1], gap))[k] + 1
            high = np.concatenate((gap, [len(a)]))[k]
            for i, j in zip(low.tolist(), high.tolist()):
                kind[i:j] = _ODD
        inside = kind != _SPACE
        begin = inside.copy()
        begin[1:] &= (kind[1:] != kind[:-1]) | (kind[1:] == _DIGIT)
        start = np.flatnonzero(begin)
        if not len(start):
            none = np.empty(0, np.int64)
            return a, none, none, none, none.view(np.uint64)
        letters = a[inside]
        first = np.cumsum(inside)[start] - 1
        size = np.diff(np.concatenate((first, [len(letters)])))
        place = np.arange(len(letters)) - np.repeat(first, size)
        return a, start, size, kind[start], weighted_sums(letters, place, first, size)

    def _learn(self, a: np.ndarray, start: np.ndarray, size: np.ndarray, kind: np.ndarray, keys: np.ndarray) -> None:
        keys, at = np.unique(keys, return_index=True)
        data = a.tobytes()
        texts = [data[i : i + n].decode() for i, n in zip(start[at].tolist(), size[at].tolist())]
        ids: list = [None] * len(texts)
        plain = np.flatnonzero(kind[at] != _ODD).tolist()
        for k in range(0, len(plain), 2048):
            some = plain[k : k + 2048]
            got = self.tokenizer.encode_batch_fast([" ".join(texts[i] for i in some)], add_special_tokens=False)[0].ids
            ends = np.flatnonzero(self.last[got]).tolist()
            if len(ends) == len(some):
                low = 0
                for i, end in zip(some, ends):
                    ids[i] = got[low : end + 1]
                    low = end + 1
        for i, x in enumerate(ids):
            if x is None:
                ids[i] = self._plain(texts[i])
        self.table.add(keys, ids)

    def _fast(self, text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, places of the units, number of ids of each unit)."""
        a, start, size, kind, keys = self._cut(text)
        code = self.table.find(keys)
        new = np.flatnonzero(code < 0)
        if len(new):
            if self.table.trim():
                new = np.flatnonzero(self.table.find(keys) < 0)
            self._learn(a, start[new], size[new], kind[new], keys[new])
            code = self.table.find(keys)
        ids, n = self.table.gather(code)
        return ids, start, n

    def encode(self, texts: list[bytes | None], end: int | None) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row, each text followed by ``end``, and the number of each text's ids."""
        counts = np.zeros(len(texts), np.int64)
        out: list[np.ndarray] = []
        held: list[tuple[int, bytes]] = []
        stop = np.array([end] if end is not None else [], np.int32)

        def flush() -> None:
            if held:
                joined = b" ".join(t for _, t in held)
                ids, start, n = self._fast(joined)
                edge = np.cumsum([len(t) + 1 for _, t in held])
                unit = np.searchsorted(start, edge)
                upto = np.concatenate(([0], np.cumsum(n)))[unit]
                for (k, _), part in zip(held, np.split(ids, upto[:-1])):
                    counts[k] += len(part)
                    out.append(part)
                    if k not in later:
                        out.append(stop)
                held.clear()

        size, later = 0, set()
        for k, t in enumerate(texts):
            t = t or b""
            if not self.fast or any(x in t for x in self.specials):
                flush()
                ids = np.array(self._plain(t.decode()), np.int32)
                counts[k] += len(ids)
                out += [ids, stop]
                continue
            while len(t) > PASS and (m := _GAP.search(t, PASS)):
                flush()
                later = {k}
                held.append((k, t[: m.start()]))
                flush()
                later, t = set(), t[m.start() :]
            held.append((k, t))
            size += len(t)
            if size > PASS:
                flush()
                size = 0
        flush()
        return np.concatenate([*out, np.empty(0, np.int32)]), counts + len(stop)


_GAP = re.compile(rb"[ \t-\r]")


@lru_cache(maxsize=2)
def chunk_encoder(path: str) -> ChunkEncoder:
    """The worker's encoder of a tokenizer file."""
    return ChunkEncoder(path)


def write(docs: DataFrame, tokenizer: str, folder: str, end: int | None = 2) -> DataFrame:
    """Writes docs (doc_id, text) as files below ``folder``; returns the manifest (file_no, file, n_ids, n_bytes)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    parts = max(1, -(-_stored(docs) // FILE_BYTES))

    def run(batches):
        fs, root = filesystem(folder)
        task = TaskContext.get()
        part, attempt = task.partitionId(), task.taskAttemptId()
        encoder = chunk_encoder(tokenizer)
        fs.create_dir(root)
        name = f"{root}/ids-{part:06d}.cmb"
        held, sizes, docs_held, total, n_bytes = [], 0, [], 0, 0
        out = None
        for batch in batches:
            ids_of = batch["doc_id"].to_pylist()
            texts = list(binaries(batch["text"]))
            for k in range(0, len(texts), 256):
                ids, counts = encoder.encode(texts[k : k + 256], end)
                held.append(ids)
                docs_held += zip(ids_of[k : k + 256], counts.tolist(), [True] * len(counts))
                sizes += len(ids)
                while sizes >= mixing_coder.BLOCK:
                    out = out or fs.open_output_stream(f"{name}.{attempt}")
                    data, held, docs_held, sizes = _block(held, docs_held, mixing_coder.BLOCK, encoder.vocab)
                    out.write(data)
                    total, n_bytes = total + mixing_coder.BLOCK, n_bytes + len(data)
        if sizes or docs_held:
            out = out or fs.open_output_stream(f"{name}.{attempt}")
            data, held, docs_held, rest = _block(held, docs_held, sizes, encoder.vocab)
            out.write(data)
            total, n_bytes = total + sizes, n_bytes + len(data)
        if out:
            out.close()
            fs.move(f"{name}.{attempt}", name)
            yield pa.RecordBatch.from_pydict({"file_no": [part], "file": [f"{folder}/ids-{part:06d}.cmb"], "n_ids": [total], "n_bytes": [n_bytes]}, schema=_MANIFEST)

    # rows that share a doc_id keep their order in the input and may be in several files
    dealt = docs.withColumn("_place", F.monotonically_increasing_id()).repartitionByRange(int(parts), "doc_id", "_place").sortWithinPartitions("doc_id", "_place").drop("_place")
    del spark
    return dealt.mapInArrow(run, "file_no long, file string, n_ids long, n_bytes long")


def _stored(docs: DataFrame) -> int:
    """Bytes of the files that docs reads, from their folders; else bytes of text, by a scan."""
    spark = docs.sparkSession
    folders = {f.rsplit("/", 1)[0] if re.search(r"\.parquet/[^/]+$", f) else f for f in docs.inputFiles()}
    if not folders:
        return docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    path, conf = spark._jvm.org.apache.hadoop.fs.Path, spark._jsc.hadoopConfiguration()
    return sum((at := path(f)).getFileSystem(conf).getContentSummary(at).getLength() for f in folders)


_MANIFEST = pa.schema([("file_no", pa.int64()), ("file", pa.string()), ("n_ids", pa.int64()), ("n_bytes", pa.int64())])


def _block(held: list, docs: list, n: int, vocab: int):
    """A packed block of the first ``n`` ids; what is left of the ids and documents."""
    ids = np.concatenate([*held, np.empty(0, np.int32)]).astype(np.int64)
    inside, left = [], n
    k = 0
    while k < len(docs) and docs[k][1] <= left:
        inside.append(docs[k])
        left -= docs[k][1]
        k += 1
    rest = docs[k:]
    if left:
        name, size, _ = rest[0]
        inside.append((name, left, False))
        rest[0] = (name, size - left, True)
    meta = np.array([(d is not None, d or 0, size, last) for d, size, last in inside], np.int64).reshape(-1, 4).T
    return mixing_coder.pack(ids[:n], np.ascontiguousarray(meta).astype("<i8").tobytes(), vocab), [ids[n:]] if len(ids) > n else [], rest, len(ids) - n


def read(manifest: DataFrame, with_ids: bool = False) -> DataFrame:
    """(file_no, doc_id, at, n_tokens, ids_crc32 and, if asked, ids) of every document in the files; ``at`` counts in the file."""

    def run(batches):
        for batch in batches:
            for number, path in zip(batch["file_no"].to_pylist(), batch["file"].to_pylist()):
                fs, at = filesystem(path)
                with fs.open_input_stream(at) as stream:
                    yield from _documents(number, io.BufferedReader(_Raw(stream), 1 << 20), with_ids)

    schema = "file_no long, doc_id long, at long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids
    n = max(1, min(manifest.count(), 20_000))
    return manifest.select("file_no", "file").repartitionByRange(n, "file_no").mapInArrow(run, schema)


class _Raw(io.RawIOBase):
    def __init__(self, stream):
        self.stream = stream

    def readable(self) -> bool:
        return True

    def readinto(self, b) -> int:
        data = self.stream.read(len(b))
        b[: len(data)] = data
        return len(data)


def _documents(number: int, stream, with_ids: bool):
    place, crc, size, parts = 0, 0, 0, []
    while (block := mixing_coder.unpack(stream.read)) is not None:
        ids, meta = block
        known, names, sizes, last = np.frombuffer(meta, "<i8").reshape(4, -1)
        data = ids.astype("<u4").tobytes()
        rows: dict[str, list] = {"file_no": [], "doc_id": [], "at": [], "n_tokens": [], "ids_crc32": []} | ({"ids": []} if with_ids else {})
        offset = 0
        for k, name, n, whole in zip(known.tolist(), names.tolist(), sizes.tolist(), last.tolist()):
            crc = zlib.crc32(data[4 * offset : 4 * (offset + n)], crc)
            if with_ids:
                parts.append(ids[offset : offset + n])
            offset, size = offset + n, size + n
            if whole:
                for key, value in zip(rows, (number, name if k else None, place, size, crc, np.concatenate([*parts, ids[:0]]).tolist() if with_ids else None)):
                    rows[key].append(value)
                place, crc, size, parts = place + size, 0, 0, []
        types = [pa.int64()] * 5 + [pa.list_(pa.int32())] * with_ids
        yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(rows.values(), types)], names=list(rows))


def placed(manifest: DataFrame, documents: DataFrame) -> DataFrame:
    """Documents with ``start``: the ids of all documents before. The manifest has one row a file."""
    before = manifest.select("file_no", (F.sum("n_ids").over(Window.orderBy("file_no")) - F.col("n_ids")).alias("before"))
    return documents.join(before, "file_no").withColumn("start", F.col("before") + F.col("at")).drop("file_no", "at", "before")


def round_trip(docs: DataFrame, tokenizer: str, end: int | None = 2) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) as read back from the files written."""
    folder = work_dir(docs.sparkSession, "token-ids")
    manifest = written(write(docs, tokenizer, folder, end), "manifest")
    return placed(manifest, read(manifest)).select("doc_id", "start", "n_tokens", "ids_crc32")
