"""What the training-data operators share: table reading, the shared work folder and byte-exact word rules."""

from __future__ import annotations

import os
import re
import sys
import tempfile
import threading
import uuid
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain
from pathlib import Path

import numpy as np
from pyspark.sql import DataFrame, SparkSession

#: ASCII white space of the word rule ``[^\x20\x09-\x0D]+``; ``bytes.split`` cuts at exactly these.
_REPO = str(Path(__file__).resolve().parents[2])


def ready(spark: SparkSession) -> SparkSession:
    """Lets Python workers of a local session import this package even if only the driver's sys.path has it."""
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", os.environ.get("PYTHONPATH", "")).split(":") if p]
    if _REPO not in paths and _REPO in [os.path.abspath(p or ".") for p in sys.path] + [_REPO]:
        env["PYTHONPATH"] = ":".join([_REPO, *paths])
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ready(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir); a folder of our own only where that setting is absent and all tasks run here."""
    sc = spark.sparkContext
    at = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        current = sc._jsc.sc().getCheckpointDir()
        at = current.get() if current.isDefined() else None
    if not at:
        if not sc.master.startswith("local"):
            raise ValueError("a cluster needs spark.checkpoint.dir, a folder that all executors share")
        at = "file://" + tempfile.mkdtemp(prefix="subsetaqp-")
        sc.setCheckpointDir(at)
    return at


_here = threading.local()


def _named() -> list[str]:
    """Work folders of this thread, in the order they were named."""
    if not hasattr(_here, "named"):
        _here.named = []
    return _here.named


def work_dir(spark: SparkSession, what: str) -> str:
    """A fresh folder under the shared one."""
    _named().append(f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}")
    return _named()[-1]


def clean(spark: SparkSession, since: int = 0, but: tuple[str, ...] = ()) -> int:
    """Deletes the work folders that this thread named from number ``since`` on, but those whose path is in ``but``; how many are left named.

    For callers that have written or collected what they need: results that still read from these folders are lost.
    """
    mine = _named()
    going = [p for p in mine[since:] if p not in but]
    for path in going:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    mine[since:] = [p for p in mine[since:] if p in but]
    return len(mine)


def named() -> tuple[str, ...]:
    return tuple(_named())


def written(df: DataFrame, what: str) -> DataFrame:
    """Cuts lineage: writes ``df`` to the shared folder and reads it back."""
    spark = df.sparkSession
    path = work_dir(spark, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def filesystem(uri: str):
    """(pyarrow filesystem, path in it) of a URI of the shared folder."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    return fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", uri))


#: Lower-cases A-Z; every other ASCII character that is no letter or digit becomes a space; bytes from 0x80 stay.
ALNUM = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or chr(b).isalnum() else 32 for b in range(256))


def space_words(text: bytes) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` after lower-casing A-Z."""
    return text.lower().split()


def alnum_words(text: bytes) -> list[bytes]:
    """Words ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` after lower-casing A-Z."""
    return text.translate(ALNUM).split()


_RANDOM = np.random.Generator(np.random.Philox(20240229)).integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
_SPACE = np.isin(np.arange(256), [32, *range(9, 14)])
_POWER = np.ones(1, np.uint64)


#: Bytes of text in one array pass, about; longer texts are cut at white space.
LONG = 8 << 20
_GAP = re.compile(rb"[ \t-\r]")


def long_parts(text: bytes) -> Iterator[bytes]:
    """The text in parts of about half of LONG, cut at white space only."""
    at = 0
    while len(text) - at > LONG // 2 and (m := _GAP.search(text, at + LONG // 2)):
        yield text[at : m.start()]
        at = m.start()
    yield text[at:]


def hashed_words(text: bytes) -> np.ndarray:
    """64-bit hashes of ``space_words(text)``, the same on every executor, without a Python object for each word."""
    if len(text) > LONG and len(parts := list(long_parts(text))) > 1:
        return np.concatenate([hashed_words(part) for part in parts])
    a = np.frombuffer(text.lower(), np.uint8)
    inside = ~_SPACE[a]
    mark = np.zeros(len(a) + 2, np.int8)
    mark[1:-1] = inside
    edge = np.flatnonzero(mark[1:] != mark[:-1])
    size = edge[1::2] - edge[::2]
    if not len(size):
        return np.empty(0, np.uint64)
    first = np.cumsum(size) - size
    letters = a[inside]
    place = np.arange(len(letters)) - np.repeat(first, size)
    return weighted_sums(letters, place, first, size)


def weighted_sums(letters: np.ndarray, place: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Hashes of the words that start at ``first`` in ``letters``; ``place`` is a letter's place in its word."""
    global _POWER
    if (longest := int(size.max())) > len(_POWER):
        _POWER = np.cumprod(np.full(2 * longest, 0x9E3779B97F4A7C15, np.uint64))
    return np.add.reduceat(_RANDOM[letters] * _POWER[place], first) + size.astype(np.uint64)


class UnitTable:
    """ids of units of text by the units' 64-bit hashes, in arrays: an open-addressed table over one row of all ids."""

    def __init__(self, limit: int = 1_000_000):
        self.limit = limit
        self.slots = 1 << (2 * limit + 100_000).bit_length()
        self.flat = np.empty(0, np.int32)
        self._reset(np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64))

    def _reset(self, keys: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> None:
        """Starts anew with the ids of ``keys``."""
        ends = np.cumsum(sizes)
        kept = self.flat[np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(starts - (ends - sizes), sizes)]
        self.flat, self.used = np.concatenate((kept, np.empty(1 << 20, np.int32))), len(kept)
        self.starts, self.sizes, self.keys = ends - sizes, sizes.copy(), keys
        self.seen = np.zeros(len(keys), np.int64)
        self.slot_key, self.slot_code = np.zeros(self.slots, np.uint64), np.full(self.slots, -1, np.int32)
        self._insert(keys, np.arange(len(keys), dtype=np.int32))

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(65 - self.slots.bit_length())).astype(np.int64)

    def _insert(self, keys: np.ndarray, codes: np.ndarray) -> None:
        at = self._home(keys)
        while len(keys):
            free = self.slot_code[at] < 0
            self.slot_key[at[free]], self.slot_code[at[free]] = keys[free], codes[free]
            lost = self.slot_code[at] != codes
            keys, codes, at = keys[lost], codes[lost], (at[lost] + 1) % self.slots

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The units' numbers, -1 where unknown."""
        at = self._home(keys)
        code = self.slot_code[at]
        going = np.flatnonzero((self.slot_key[at] != keys) & (code >= 0))
        while len(going):
            at[going] = (at[going] + 1) % self.slots
            code[going] = self.slot_code[at[going]]
            going = going[(self.slot_key[at[going]] != keys[going]) & (code[going] >= 0)]
        return code

    def trim(self) -> bool:
        """Once over the limit, keeps only units that were seen again and again."""
        if len(self.keys) <= self.limit:
            return False
        kept = np.flatnonzero(self.seen > 3)[: self.limit // 2]
        self._reset(self.keys[kept], self.starts[kept], self.sizes[kept])
        return True

    def add(self, keys: np.ndarray, ids: list) -> None:
        """New, different keys with the ids of each."""
        sizes = np.fromiter(map(len, ids), np.int64, len(ids))
        need = self.used + int(sizes.sum())
        if need > len(self.flat):
            self.flat = np.concatenate((self.flat, np.empty(max(need, len(self.flat)), np.int32)))
        self.flat[self.used : need] = np.fromiter(chain.from_iterable(ids), np.int32, need - self.used)
        self.starts = np.concatenate((self.starts, self.used + np.cumsum(sizes) - sizes))
        self.sizes = np.concatenate((self.sizes, sizes))
        self.seen = np.concatenate((self.seen, np.zeros(len(ids), np.int64)))
        self._insert(keys, np.arange(len(self.keys), len(self.keys) + len(keys), dtype=np.int32))
        self.keys = np.concatenate((self.keys, keys))
        self.used = need

    def gather(self, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(all ids in a row, number of ids of each unit)."""
        self.seen += np.bincount(code, minlength=len(self.seen))
        n = self.sizes[code]
        return joined(self.flat, self.starts[code], n), n


def joined(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The stretches of ``flat`` one after the other."""
    ends = np.cumsum(size)
    return flat[np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(start - (ends - size), size)]


class Memo(dict):
    """A dict that computes what is missing; it starts anew beyond ``limit`` entries, so memory stays bounded."""

    def __init__(self, make, limit: int = 100_000):
        super().__init__()
        self.make, self.limit = make, limit

    def __missing__(self, key):
        if len(self) >= self.limit:
            self.clear()
        out = self[key] = self.make(key)
        return out


def slices(batch, rows: int = 1000):
    """A record batch in smaller ones, so that what is made of a batch stays small."""
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def texts_of(batch):
    """The text column, or the text in the column that holds whole rows."""
    return batch["text"] if "text" in batch.schema.names else batch["_all"].field("text")


_remembered: list = []


def remembered(limit: int):
    """lru_cache for what a worker's later tasks can use again; it is emptied once a task of another operator begins there."""

    def wrap(function):
        _remembered.append(lru_cache(maxsize=limit)(function))
        return _remembered[-1]

    return wrap


def forget(but: str) -> None:
    """Empties what operators other than that of module ``but`` remember in this process."""
    for cache in _remembered:
        if cache.__module__ != but:
            cache.cache_clear()


def tidied(function):
    """A mapInArrow function that gives freed memory back to the system when a task ends; workers live on.

    Before it begins, what other operators have remembered in the worker goes.
    """

    def run(batches):
        forget(function.__module__)
        yield from function(batches)
        import ctypes
        import gc

        import pyarrow as pa

        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # no glibc
            pass

    return run


def binaries(column) -> Iterator[bytes | None]:
    """The UTF-8 bytes of an Arrow string column, whole, without decoding."""
    import pyarrow as pa

    return iter(column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist())
