"""Byte-level BPE: text to token ids and back.

Pre-tokens are located without regular expressions. Each character becomes a symbol (its class and, for white space and
apostrophes, what follows); each symbol is a transition function on eight states; the functions are composed by an
associative scan over blocks; a boundary lies where (state before, symbol) says so. The byte slices between boundaries
go through pair merging, whose results are kept in a bounded cache.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from streamtruss.llm.common import STEP_CHARS, HashIndex, mix, slices, tidy

LETTER, DIGIT, OTHER, BLANK = range(4)
#: Symbols: a letter, a digit, another sign, an apostrophe that opens a suffix of one or two letters, a blank that joins
#: what follows, a last blank that doesn't, a blank before blanks or the end, and the end of a text.
SYM_L, SYM_N, SYM_O, SYM_A1, SYM_A2, SYM_JOIN, SYM_LAST, SYM_RUN, SYM_END = range(9)
#: States: nothing open; in letters, digits, signs; after a joining blank; in blanks; one or two letters of a suffix to come.
IDLE, IN_L, IN_N, IN_O, JOINED, IN_RUN, ONE, TWO = range(8)
#: Entries of the cache of merged pre-tokens; it starts anew when full.
CACHE_ENTRIES = 150_000
#: From this many bytes on, pair merging uses a heap.
LONG_PIECE = 96
NONE = 2**31 - 1
#: Code points that are classified at once.
CLASS_STEP = 1 << 12
#: White space of the tokenizers' \s (fixed values): code points.
BLANKS = [9, 10, 11, 12, 13, 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]


@lru_cache(1)
def _classes() -> np.ndarray:
    """Class of every code point, by the Unicode tables of the tokenizer library itself: other libraries have other versions."""
    import tiktoken

    table = np.full(0x110000, OTHER, dtype=np.uint8)
    for pattern, cls in ((r"\p{L}", LETTER), (r"\p{N}", DIGIT)):
        bytes_of = tiktoken.Encoding("classes", pat_str=pattern, mergeable_ranks={bytes([b]): b for b in range(256)}, special_tokens={})
        for at in range(0, 0x110000, CLASS_STEP):  # in runs, as every worker of an executor does this at the same time
            some = "".join(chr(c) for c in range(at, at + CLASS_STEP) if not 0xD800 <= c < 0xE000)
            table[np.frombuffer(bytes(bytes_of.encode_ordinary(some)).decode("utf-8").encode("utf-32-le"), dtype=np.uint32)] = cls
    table[BLANKS] = BLANK
    return table


def _transition(state: int, symbol: int) -> int:
    if symbol == SYM_L:
        return {ONE: IDLE, TWO: ONE}.get(state, IN_L)
    if symbol in (SYM_A1, SYM_A2):  # inside signs, or after a joining blank, it is a sign like others
        return IN_O if state in (IN_O, JOINED) else (ONE if symbol == SYM_A1 else TWO)
    return {SYM_N: IN_N, SYM_O: IN_O, SYM_JOIN: JOINED, SYM_LAST: IDLE, SYM_RUN: IN_RUN, SYM_END: IDLE}[symbol]


def _starts_token(state: int, symbol: int) -> bool:
    if symbol == SYM_L:
        return state not in (IN_L, JOINED, ONE, TWO)
    if symbol == SYM_N:
        return state not in (IN_N, JOINED)
    if symbol in (SYM_O, SYM_A1, SYM_A2):
        return state not in (IN_O, JOINED)
    return symbol != SYM_RUN or state != IN_RUN


@lru_cache(1)
def _monoid() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Function of each symbol, composition table, application table, boundary table."""
    states = range(8)
    known: dict[tuple, int] = {tuple(states): 0}
    symbols = [known.setdefault(tuple(_transition(s, y) for s in states), len(known)) for y in range(9)]
    queue = list(known)
    for f in queue:  # closes under composition with the symbols' functions
        for g in [list(known)[i] for i in set(symbols)]:
            h = tuple(g[f[s]] for s in states)
            if h not in known:
                known[h] = len(known)
                queue.append(h)
    fs = list(known)
    compose = np.array([[known.get(tuple(g[f[s]] for s in states), 0) for g in fs] for f in fs], dtype=np.uint8)
    return np.array(symbols, dtype=np.uint8), compose, np.array(fs, dtype=np.uint8), np.array([[_starts_token(s, y) for y in range(9)] for s in states])


def _scan(functions: np.ndarray, compose: np.ndarray, width: int = 64) -> np.ndarray:
    """Inclusive associative scan: item i is the composition of functions[0..i]."""
    n = len(functions)
    if n <= width:
        out = functions.copy()
        for i in range(1, n):
            out[i] = compose[out[i - 1], out[i]]
        return out
    rows = -(-n // width)
    grid = np.zeros((width, rows), dtype=np.uint8)  # 0 is the identity
    padded = np.zeros(rows * width, dtype=np.uint8)
    padded[:n] = functions
    grid[:] = padded.reshape(rows, width).T
    for j in range(1, width):
        grid[j] = compose[grid[j - 1], grid[j]]
    carry = np.concatenate((np.zeros(1, dtype=np.uint8), _scan(grid[-1], compose, width)[:-1]))
    return compose[carry[None, :], grid].T.reshape(-1)[:n]


def piece_starts(code_points: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Indices where a pre-token starts; at each of ends lies one separator, which counts as a start of its own."""
    symbol_function, compose, apply, boundary = _monoid()
    cls = _classes()[code_points]
    n = len(cls)
    is_end = np.zeros(n, dtype=bool)
    is_end[ends] = True
    symbols = cls.copy()
    blank = np.flatnonzero((cls == BLANK) & ~is_end)
    after = blank + 1
    run = is_end[after] | (cls[after] == BLANK)
    symbols[blank] = np.where(run, SYM_RUN, np.where(code_points[blank] == 32, SYM_JOIN, SYM_LAST))
    quote = np.flatnonzero((code_points == 39) & ~is_end)
    a, b = code_points[quote + 1], code_points[np.minimum(quote + 2, n - 1)]
    single = np.isin(a, [ord(c) for c in "stmd"])
    double = ((a == ord("r")) | (a == ord("v"))) & (b == ord("e")) | (a == ord("l")) & (b == ord("l"))
    symbols[quote] = np.where(single, SYM_A1, np.where(double, SYM_A2, SYM_O))
    symbols[ends] = SYM_END
    prefix = _scan(symbol_function[symbols], compose)
    before = np.concatenate((np.zeros(1, dtype=np.uint8), apply[prefix[:-1], IDLE]))
    return np.flatnonzero(boundary[before, symbols])


class Tokenizer:
    """Ranks of a byte-level BPE, encoding by cached pair merging."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.pieces = [b""] * (max(self.ranks.values()) + 1)
        for piece, rank in self.ranks.items():
            self.pieces[rank] = piece
        self.byte_ids = np.array([self.ranks[bytes([b])] for b in range(256)], dtype=np.int32)
        pairs, merged = array("Q"), array("i")
        for piece, rank in self.ranks.items():
            for i in range(1, len(piece)):
                if (left := self.ranks.get(piece[:i])) is not None and (right := self.ranks.get(piece[i:])) is not None:
                    pairs.append(left << 32 | right)
                    merged.append(rank)
        self.pair_index = HashIndex(mix(np.frombuffer(pairs, dtype=np.uint64)))
        self.pair_rank = np.append(np.frombuffer(merged, dtype=np.int32), np.int32(NONE))
        self.cache: dict[bytes, bytes] = {}

    def _rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each merged pair, NONE where there is none."""
        return self.pair_rank[self.pair_index.find(mix(left.astype(np.uint64) << np.uint64(32) | right.astype(np.uint64)))]

    def merge_many(self, pieces: list[bytes]) -> list[bytes]:
        """Packed ids of many pre-tokens at once, each of at most LONG_PIECE bytes: one merge of every piece a turn.

        In each, the adjacent pair of lowest rank merges first, the leftmost among equals.
        """
        m, width = len(pieces), max(map(len, pieces))
        length = np.fromiter(map(len, pieces), dtype=np.int64, count=m)
        text = np.frombuffer(b"".join(p.ljust(width, b"\0") for p in pieces), dtype=np.uint8).reshape(m, width)
        ids = np.full((m, width + 1), -1, dtype=np.int32)
        inside = np.arange(width) < length[:, None]
        ids[:, :width][inside] = self.byte_ids[text[inside]]
        right = np.tile(np.arange(1, width + 2, dtype=np.int32), (m, 1))
        right[:, width] = width
        left = np.tile(np.arange(-1, width, dtype=np.int32), (m, 1))
        rank = np.full((m, width + 1), NONE, dtype=np.int32)
        paired = np.flatnonzero((np.arange(1, width + 1) < length[:, None]).ravel())
        r, c = np.divmod(paired, width)
        rank[r, c] = self._rank(ids[r, c], ids[r, c + 1])
        rows = np.arange(m)
        while len(rows):
            at = rank[rows].argmin(axis=1)
            low = rank[rows, at]
            go = low < NONE
            rows, at, low = rows[go], at[go], low[go]
            gone = right[rows, at]
            far = right[rows, gone]
            ids[rows, at], ids[rows, gone] = low, -1
            right[rows, at], left[rows, far] = far, at
            rank[rows, gone] = NONE
            near = left[rows, at]
            for i, j in ((at, far), (near, at)):
                x, y = ids[rows, i], ids[rows, j]
                ok = np.flatnonzero((i >= 0) & (x >= 0) & (y >= 0))
                edge = np.flatnonzero((i >= 0) & (y < 0))
                rank[rows[ok], i[ok]] = self._rank(x[ok], y[ok])
                rank[rows[edge], i[edge]] = NONE
        kept = ids >= 0
        ends = np.cumsum(kept.sum(axis=1)) * 4
        flat = ids[kept].astype("<u4").tobytes()
        return [flat[a:b] for a, b in zip([0, *ends.tolist()], ends.tolist(), strict=False)]

    def _merge_long(self, piece: bytes) -> list[int]:
        """The same for one long pre-token, with a heap of pairs over linked bytes."""
        n, ranks = len(piece), self.ranks
        right, left, size = list(range(1, n + 1)), list(range(-1, n - 1)), [1] * n
        heap = [(r, i, 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, length = heapq.heappop(heap)
            j = right[i] if size[i] else n
            if j >= n or size[i] + size[j] != length:
                continue  # one side has merged since
            size[i], size[j], right[i] = length, 0, right[j]
            if right[i] < n:
                left[right[i]] = i
                if (r := ranks.get(piece[i : i + length + size[right[i]]])) is not None:
                    heapq.heappush(heap, (r, i, length + size[right[i]]))
            if (k := left[i]) >= 0 and (r := ranks.get(piece[k : i + length])) is not None:
                heapq.heappush(heap, (r, k, i + length - k))
        return [ranks[piece[i : i + size[i]]] for i in range(n) if size[i]]

    def _learn(self, pieces: list[bytes]) -> None:
        """Bring the ids of all these pre-tokens into the cache."""
        new = set(pieces)
        if len(self.cache) + len(new) > CACHE_ENTRIES:
            self.cache.clear()
        todo: dict[int, list[bytes]] = {}
        for p in new.difference(self.cache):
            if (whole := self.ranks.get(p)) is not None:
                self.cache[p] = whole.to_bytes(4, "little")
            elif len(p) > LONG_PIECE:
                self.cache[p] = np.array(self._merge_long(p), dtype="<u4").tobytes()
            else:
                todo.setdefault(-(-len(p) // 4), []).append(p)
        for some in todo.values():
            self.cache.update(zip(some, self.merge_many(some), strict=True))

    def decode(self, ids: bytes) -> bytes:
        """Bytes of ids given as little-endian unsigned 32-bit integers."""
        return b"".join(map(self.pieces.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))

    def encode(self, texts: list) -> Iterator[tuple[bytes, np.ndarray]]:
        """For each text: its ids packed as little-endian unsigned 32-bit integers, and each pre-token's first byte."""
        for group in _segments(texts):
            joined = "".join(s + "\n" for _, s in group)
            points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
            ends = np.cumsum([len(s) + 1 for _, s in group]) - 1
            starts = piece_starts(points, ends)
            raw = joined.encode("utf-8", "surrogatepass")
            offset = np.concatenate(([0], np.cumsum(1 + (points >= 0x80) + (points >= 0x800) + (points >= 0x10000))))
            at = offset[starts]
            places = at.tolist()
            pieces = [raw[a:b] for a, b in zip(places, places[1:], strict=False)]
            self._learn(pieces)
            stops = np.searchsorted(starts, ends)
            first = 0
            for (_, s), stop, end in zip(group, stops.tolist(), ends.tolist(), strict=True):
                base = int(offset[end - len(s)])
                yield b"".join(map(self.cache.__getitem__, pieces[first:stop])), at[first:stop] - base
                first = stop + 1


def _segments(texts: list, most: int = STEP_CHARS // 2) -> Iterator[list[tuple[int, str]]]:
    """Groups of texts of about most characters in all; never splits a text."""
    group, size = [], 0
    for i, text in enumerate(texts):
        if group and size + len(text) > most:
            yield group
            group, size = [], 0
        group.append((i, text))
        size += len(text)
    if group:
        yield group


def safe_parts(text: str, limit: int = STEP_CHARS) -> list[str]:
    """A very long text in parts whose pre-tokens are the whole's: cuts lie before a blank that follows a non-blank."""
    parts, at = [], 0
    while len(text) - at > limit:
        i = at + limit
        while i < len(text) and not (ord(text[i]) in _BLANK_SET and ord(text[i - 1]) not in _BLANK_SET):
            i += 1
        parts.append(text[at:i])
        at = i
    return [*parts, text[at:]]


_BLANK_SET = frozenset(BLANKS)
_loaded: dict[str, Tokenizer] = {}


def tokenizer(path: str) -> Tokenizer:
    """The tokenizer of a rank file, loaded once per process."""
    if path not in _loaded:
        _loaded[path] = Tokenizer(path)
    return _loaded[path]


def _rest(path: str) -> None:
    """At the end of a task: no more than the ranks stays."""
    tokenizer(path).cache.clear()
    tidy()


def _encoded(path: str, texts: list) -> Iterator[tuple[bytes, np.ndarray]]:
    """Ids and first bytes of whole texts, null as empty; texts of any length go through in parts."""
    parts = [safe_parts(t or "") for t in texts]
    done = tokenizer(path).encode([p for ps in parts for p in ps])
    for ps in parts:
        if len(ps) == 1:
            yield next(done)
            continue
        ids, firsts, base = [], [], 0
        for p in ps:
            i, f = next(done)
            ids.append(i)
            firsts.append(f + base)
            base += len(p.encode("utf-8", "surrogatepass"))
        yield b"".join(ids), np.concatenate(firsts)


def encode(df: DataFrame, rank_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids, piece_starts) of every row.

    ids is binary, little-endian unsigned 32-bit; piece_starts, of the same form, has the first byte of each pre-token,
    so that a range of bytes can be decoded alone. Null text counts as empty (no ids); an empty table gives no rows;
    ids repeat as the input's do, and other columns are left behind.
    """
    kind = df.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole)):
            ids, firsts = zip(*_encoded(rank_file, batch.column(1).to_pylist()), strict=True)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(i) // 4 for i in ids], pa.int64()), pa.array(ids, pa.binary()), pa.array([f.astype("<u4").tobytes() for f in firsts], pa.binary())],
                names=[id_col, "n_tokens", "ids", "piece_starts"],
            )
        _rest(rank_file)

    return df.select(id_col, text_col).mapInArrow(run, f"{id_col} {kind}, n_tokens long, ids binary, piece_starts binary")


def decode(df: DataFrame, rank_file: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, bytes): what the packed ids of every row stand for. Null ids decode to no bytes."""
    kind = df.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in batches:
            out = [tokenizer(rank_file).decode(x or b"") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], names=[id_col, "bytes"])

    return df.select(id_col, ids_col).mapInArrow(run, f"{id_col} {kind}, bytes binary")


def round_trip(df: DataFrame, rank_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256): encode and decode in one pass, without moving the ids between."""
    kind = df.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole)):
            n, a, b = [], [], []
            for ids, _ in _encoded(rank_file, batch.column(1).to_pylist()):
                n.append(len(ids) // 4)
                a.append(hashlib.sha256(ids).hexdigest())
                b.append(hashlib.sha256(tokenizer(rank_file).decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])
        _rest(rank_file)

    return df.select(id_col, text_col).mapInArrow(run, f"{id_col} {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
