"""Helpers that several corpus operators share: grouped Arrow streams, word hashes, look-up of hashes."""

from __future__ import annotations

import ctypes
import ctypes.util
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from streamtruss.plans.durable import cut, forget, release, shared_dir

__all__ = ["BROADCAST_BYTES", "STEP_CHARS", "HashIndex", "cut", "fold", "forget", "free_name", "groups", "maybe_broadcast", "mix", "release", "shared_dir", "shingle_sets", "slice_hashes", "slices", "small_batches", "steps", "tidy", "words_of"]

#: Characters of text that one vectorised step looks at; a single longer text is a step of its own.
STEP_CHARS = 1 << 19
#: Bytes, as counted by width_of, that may be broadcast; beyond it the join shuffles.
BROADCAST_BYTES = 32 << 20
#: Bytes taken for a value of unbounded type where a broadcast is weighed: such columns are broadcast in small tables only.
WIDE = 1 << 10

#: Rows of whole texts that go to a Python worker at once: the executor holds a batch once or twice, and the worker again.
ARROW_ROWS, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 1_000


def width_of(df: DataFrame) -> int:
    """Bytes of a row: 8 a column of fixed size, WIDE a string, array or the like, 16 of overhead."""
    fixed = ("byte", "short", "integer", "long", "float", "double", "boolean", "date", "timestamp", "timestamp_ntz")
    return 16 + sum(8 if f.dataType.typeName() in fixed else WIDE for f in df.schema.fields)


def maybe_broadcast(df: DataFrame, rows: int) -> DataFrame:
    """df, broadcast if so many rows of its width stay under BROADCAST_BYTES."""
    return F.broadcast(df) if rows * width_of(df) <= BROADCAST_BYTES else df


def tidy() -> None:
    """Give freed memory back to the system: Python workers live on from task to task and stage to stage."""
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(ctypes.util.find_library("c"))
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def small_batches(spark: SparkSession) -> None:
    """Let BATCH_ROWS rows be an Arrow batch in this session, unless it names a number itself."""
    if ARROW_ROWS not in spark.conf.getAll:
        spark.conf.set(ARROW_ROWS, BATCH_ROWS)


def free_name(df: DataFrame, name: str) -> str:
    """name, with underscores before it until df has no such column in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def fold(id_col: str):
    """crc32 of the id as text, modulo 5; 0 is held out."""
    return F.crc32(F.col(id_col).cast("string")) % 5


def groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Contiguous groups of a stream sorted by key, one table each; holds one group at a time."""
    held: list[pa.Table] = []
    held_key = None
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([batch])
        keys = np.asarray(table.column(key).to_numpy())
        edges = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        for lo, hi in zip(edges, np.append(edges[1:], len(keys)), strict=True):
            if held and keys[lo] != held_key:
                yield pa.concat_tables(held)
                held = []
            held_key = keys[lo]
            held.append(table.slice(lo, hi - lo))
    if held:
        yield pa.concat_tables(held)


def slices(batch: pa.RecordBatch, rows: int = 256) -> Iterator[pa.RecordBatch]:
    """A batch in parts of some rows, so that Python objects exist for few of them at a time."""
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def steps(texts: list, limit: int = STEP_CHARS) -> Iterator[tuple[int, list]]:
    """Runs of texts of about limit characters in all, with the index of the first."""
    at, size = 0, 0
    for i, text in enumerate(texts):
        n = len(text) if text is not None else 0
        if size and size + n > limit:
            yield at, texts[at:i]
            at, size = i, 0
        size += n
    if at < len(texts):
        yield at, texts[at:]


_M = np.uint64(0x9E3779B97F4A7C15)
_powers = np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)
_bytes = np.random.Generator(np.random.PCG64(20240607)).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words whose output bits all depend on all input bits."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


#: Powers that are kept; longer runs are made as needed.
KEPT_POWERS = 1 << 20


def _geometric(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) >= n:
        return _powers[0][:n], _powers[1][:n]
    with np.errstate(over="ignore"):
        inverse = np.uint64(pow(int(_M), -1, 2**64))
        made = tuple(np.concatenate(([np.uint64(1)], np.cumprod(np.full(n - 1, m, dtype=np.uint64)))) for m in (_M, inverse))
    if n <= KEPT_POWERS:
        _powers = made
    return made


_blank = np.zeros(256, dtype=bool)
_blank[[0x20, *range(0x09, 0x0E)]] = True


def slice_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte slices [start, end) of raw, from one prefix sum of a polynomial with an odd base."""
    with np.errstate(over="ignore"):
        up, down = _geometric(len(raw) + 1)
        sums = np.concatenate(([np.uint64(0)], np.cumsum(_bytes[raw] * up[:-1])))
        return mix((sums[ends] - sums[starts]) * down[starts])


def words_of(texts: list) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words ([^\\x20\\x09-\\x0D]+, A-Z lower-cased) of all texts, and where each text's words begin (len + 1)."""
    joined = b" ".join((t or "").encode("utf-8", "surrogatepass").lower() + b" " for t in texts)
    lengths = np.array([len((t or "").encode("utf-8", "surrogatepass")) + 2 for t in texts], dtype=np.int64)
    raw = np.frombuffer(joined + b" ", dtype=np.uint8)
    blank = _blank[raw]
    starts = np.flatnonzero(~blank[1:] & blank[:-1]) + 1
    if len(raw) and not blank[0]:
        starts = np.concatenate(([0], starts))
    ends = np.flatnonzero(blank[1:] & ~blank[:-1]) + 1
    first = np.concatenate(([0], np.cumsum(lengths)))
    return slice_hashes(raw, starts, ends), np.searchsorted(starts, first)


def shingle_sets(words: np.ndarray, width: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of width words of one text; with fewer words, the whole as one; none without words."""
    if not len(words):
        return np.zeros(0, dtype=np.uint64)
    with np.errstate(over="ignore"):
        if len(words) < width:
            h = np.uint64(len(words))
            for w in words:
                h = mix(np.array([h * _M + w]))[0]
            return np.array([h], dtype=np.uint64)
        h = np.zeros(len(words) - width + 1, dtype=np.uint64)
        for i in range(width):
            h = mix(h * _M + words[i : len(words) - width + 1 + i])
        return np.unique(h)


class HashIndex:
    """Positions of 64-bit hashes in a sorted array, found through the run of equal leading bits; for many look-ups at once."""

    def __init__(self, keys: np.ndarray):
        self.order = np.argsort(keys, kind="stable")
        self.keys = keys[self.order]
        bits = max(1, int(np.ceil(np.log2(max(2, 2 * len(keys))))))
        self.shift = np.uint64(64 - bits)
        self.start = np.searchsorted(self.keys >> self.shift, np.arange(2**bits + 1, dtype=np.uint64)).astype(np.int32 if len(keys) < 2**31 else np.int64)
        self.longest = int(np.max(np.diff(self.start), initial=0))
        self.padded = np.concatenate((self.keys, np.zeros(1, dtype=np.uint64)))

    def find(self, h: np.ndarray) -> np.ndarray:
        """Index into the keys as given, -1 where absent."""
        top = (h >> self.shift).astype(np.int64)
        at, end = self.start[top], self.start[top + 1]
        out = np.full(len(h), -1, dtype=np.int64)
        todo = np.arange(len(h))
        for _ in range(self.longest):
            open_ = at < end
            hit = open_ & (self.padded[at] == h)
            if hit.any():
                out[todo[hit]] = self.order[at[hit]]
            go = open_ & ~hit
            todo, at, end, h = todo[go], at[go] + 1, end[go], h[go]
            if not len(todo):
                break
        return out
