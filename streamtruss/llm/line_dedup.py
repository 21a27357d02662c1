"""Fuzzy line dedup: MinHash bands over character shingles, exact Jaccard, distributed union-find.

A line is the set of its runs of SHINGLE characters, from every position. Its minimum hashes under HASHES orders make the keys of
its bands; lines that share a band, directly or over others, form a candidate class; large classes are cut by wider bands. All pairs of
a class are compared exactly or ruled out by bounds, and of each component of like lines the first occurrence stays.

Shingling and comparing are vectorised over Arrow batches, all else is DataFrame operations. Shingles at every position made
by DataFrame functions alone take more than the whole budget of this operator before anything is compared (README).
"""

from __future__ import annotations

import math
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, DataType, IntegerType, LongType, ShortType

from streamtruss.llm import signature_tree
from streamtruss.llm.common import BROADCAST_BYTES, cut, forget, free_name, maybe_broadcast, mix, release, slice_hashes, slices, tidy
from streamtruss.llm.components import connected_components
from streamtruss.llm.signature_tree import bands as wide_bands
from streamtruss.llm.signature_tree import links_of, meetings

SHINGLE = 10
#: Hashes to a band, and the probability with which two lines at the threshold share no band, at most: 10 bands at 0.8.
PER_BAND, MISS = 3, 0.001
#: Bytes of lines that are signed at once; a longer line is signed in overlapping pieces.
PIECE = 1 << 16
#: Wide bands of large classes that are met at once.
BANDS_AT_ONCE = 16
#: Rows of documents whose keys meet in the task already, over its batches.
SIGNED_ROWS = 10_000


def bands(num: int, den: int) -> int:
    """Bands that keep the miss at a similarity of num / den."""
    return max(1, math.ceil(math.log(MISS) / math.log(1 - (num / den) ** PER_BAND))) if num < den else 1


def factors(n_bands: int, per_band: int = PER_BAND) -> np.ndarray:
    """Odd multipliers, each of which orders the hashes anew."""
    return (mix(np.arange(1, n_bands * per_band + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(32)).astype(np.uint32) | np.uint32(1)


def shingle_hashes(raw: np.ndarray) -> np.ndarray:
    """Hashes of the runs of SHINGLE characters of a UTF-8 line, from every position; of a shorter line the whole as one."""
    at = np.append(np.flatnonzero((raw & 0xC0) != 0x80), len(raw))
    n = len(at) - 1
    if n <= SHINGLE:
        return slice_hashes(raw, at[:1], at[-1:])
    return slice_hashes(raw, at[: n - SHINGLE + 1], at[SHINGLE:])


def signatures(lines: list[bytes], n_bands: int, per_band: int = PER_BAND, first: int = 0) -> np.ndarray:
    """Keys of the bands from first to n_bands (lines x bands) of lines that are not empty."""
    orders = factors(n_bands, per_band)[first * per_band :]
    low = np.full((len(lines), len(orders)), 2**32 - 1, dtype=np.uint32)
    for run in _runs(lines):
        _sign(run, low, orders)
    key = np.tile(mix(np.arange(first + 1, n_bands + 1, dtype=np.uint64)), (len(lines), 1))
    with np.errstate(over="ignore"):
        for c in range(per_band):
            key = mix(key * np.uint64(0x9E3779B97F4A7C15) + low[:, c::per_band].astype(np.uint64))
    return key.view(np.int64)


def _runs(lines: list[bytes]):
    """The pieces of lines, each with its line's place, in runs of about PIECE bytes."""
    run: list[tuple[int, bytes]] = []
    held = 0
    for i, line in enumerate(lines):
        for piece in _pieces(line):
            run.append((i, piece))
            held += len(piece)
            if held >= PIECE:
                yield run
                run, held = [], 0
    if run:
        yield run


def _pieces(line: bytes):
    """A line in parts of about PIECE bytes that begin SHINGLE - 1 characters before the last one ended."""
    if len(line) <= PIECE:
        yield line
        return
    raw = np.frombuffer(line, dtype=np.uint8)
    at = np.append(np.flatnonzero((raw & 0xC0) != 0x80), len(raw))
    step = PIECE // 4
    for lo in range(0, max(1, len(at) - SHINGLE), step):
        yield line[at[lo] : at[min(len(at) - 1, lo + step + SHINGLE - 1)]]


def _hashes_of(run: list[tuple[int, bytes]]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles of some pieces, one piece after another, and where each piece's begin."""
    raw = np.frombuffer(b"".join(p for _, p in run), dtype=np.uint8)
    ends = np.cumsum([len(p) for _, p in run])
    begins = np.concatenate(([0], ends[:-1]))
    at = np.flatnonzero((raw & 0xC0) != 0x80)
    first = np.searchsorted(at, begins)
    n = np.diff(np.append(first, len(at)))  # characters of each piece
    at = np.append(at, len(raw))
    # the last SHINGLE - 1 characters of a piece begin no shingle; a piece that is too short is one
    many = np.maximum(n - SHINGLE + 1, 1)
    starts = np.concatenate(([0], np.cumsum(many)[:-1]))
    index = np.arange(int(many.sum())) + np.repeat(first - starts, many)
    stop = np.minimum(at[np.minimum(index + SHINGLE, len(at) - 1)], np.repeat(ends, many))
    return slice_hashes(raw, at[index], stop), starts


def _sign(run: list[tuple[int, bytes]], low: np.ndarray, orders: np.ndarray) -> None:
    """Lower the minimum hashes of lines by those of some pieces."""
    found, starts = _hashes_of(run)
    h = (found >> np.uint64(32)).astype(np.uint32)
    owner = np.array([i for i, _ in run], dtype=np.int64)
    with np.errstate(over="ignore"):
        for k, order in enumerate(orders):
            np.minimum.at(low[:, k], owner, np.minimum.reduceat(h * order, starts))


LINES, KEYS, STARS = range(3)
_ROWS = "kind byte, bucket int, line_no int, h long, g long, pairs binary"


def _signed(docs: DataFrame, n_bands: int, buckets: int) -> DataFrame:
    """Rows of three kinds, from docs (doc, text).

    LINES: (doc, line_no, h, g) of every line with a character that isn't blank; h and g are independent hashes of the line.
    KEYS: (bucket, pairs), packed (key of a band, h) of the distinct lines of SIGNED_ROWS documents, of which one for each key goes on.
    STARS: (h, g) of a line and the one that goes on for a key that both have.
    """
    kind = docs.schema["doc"].dataType.simpleString()

    def rows(what: int, owners: pa.Array, **columns) -> pa.RecordBatch:
        n = len(next(iter(columns.values())))
        types = {"bucket": pa.int32(), "line_no": pa.int32(), "h": pa.int64(), "g": pa.int64(), "pairs": pa.binary()}
        cells = [pa.array(columns[c], t) if c in columns else pa.nulls(n, t) for c, t in types.items()]
        return pa.RecordBatch.from_arrays([owners if owners is not None else pa.nulls(n, doc_type[0]), pa.array(np.full(n, what, dtype=np.int8)), *cells], names=["doc", "kind", *types])

    doc_type: list[pa.DataType] = [pa.null()]

    def met(ids: list[np.ndarray], keys: list[np.ndarray]):
        owner, first = np.unique(np.concatenate(ids), return_index=True)
        key = np.concatenate(keys)[first].ravel()
        owner = np.repeat(owner, n_bands)
        order = np.argsort(key, kind="stable")  # owners are in order
        key, owner = key[order], owner[order]
        fresh = np.concatenate(([True], key[1:] != key[:-1])) if len(key) else np.zeros(0, dtype=bool)
        centre = owner[fresh][np.cumsum(fresh) - 1] if len(key) else owner
        stars = np.unique(np.stack((owner[~fresh], centre[~fresh])), axis=1)
        yield rows(STARS, None, h=stars[0], g=stars[1])
        some, packed = _packed(np.stack((key[fresh], owner[fresh]), axis=1), buckets)
        yield rows(KEYS, None, bucket=some, pairs=packed)

    def run(batches):
        held, ids, keys = 0, [], []
        for batch in batches:
            doc_type[0] = batch.column(0).type
            for part in slices(batch):
                at, number, line_of = [], [], []
                index: dict[bytes, int] = {}
                for i, text in enumerate(part.column(1).to_pylist()):
                    for k, line in enumerate(text.encode("utf-8", "surrogatepass").split(b"\n")):
                        if line.strip():
                            at.append(i)
                            number.append(k)
                            line_of.append(index.setdefault(line, len(index)))
                if not index:
                    continue
                distinct = list(index)
                which = np.array(line_of, dtype=np.int64)
                h, g = (np.array([f(x) for x in distinct], dtype=np.uint64).view(np.int64) for f in hashes())
                yield rows(LINES, part.column(0).take(pa.array(at, pa.int64())), line_no=number, h=h[which], g=g[which])
                ids.append(h)
                keys.append(signatures(distinct, n_bands))
            held += batch.num_rows
            if held >= SIGNED_ROWS and ids:
                yield from met(ids, keys)
                held, ids, keys = 0, [], []
        if ids:
            yield from met(ids, keys)
        tidy()

    return docs.mapInArrow(run, f"doc {kind}, {_ROWS}")


def _packed(pairs: np.ndarray, buckets: int) -> tuple[np.ndarray, list[bytes]]:
    """(buckets, bytes): the pairs (key, line) of each bucket that has some."""
    if not len(pairs):
        return np.zeros(0, dtype=np.int64), []
    bucket = (mix(pairs[:, 0].view(np.uint64).copy()) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    pairs, bucket = pairs[order], bucket[order]
    cuts = np.flatnonzero(np.diff(bucket)) + 1
    return bucket[np.concatenate(([0], cuts))], [p.astype("<i8").tobytes() for p in np.split(pairs, cuts)]


def _met(keyed: DataFrame, buckets: int) -> DataFrame:
    """(u, v): of the pairs of every bucket, every line of a key with the key's least."""

    def run(batches):
        held = [np.frombuffer(p, dtype="<i8") for batch in batches for p in batch.column(0).to_pylist()]
        pairs = np.concatenate([np.zeros(0, dtype=np.int64), *held]).reshape(-1, 2)
        order = np.argsort(pairs[:, 0])
        key, line = pairs[order, 0], pairs[order, 1]
        fresh = np.concatenate(([True], key[1:] != key[:-1])) if len(key) else np.zeros(0, dtype=bool)
        least = np.minimum.reduceat(line, np.flatnonzero(fresh)) if len(key) else line
        u, v = line, least[np.cumsum(fresh) - 1] if len(key) else line
        yield pa.RecordBatch.from_arrays([pa.array(u[u != v]), pa.array(v[u != v])], names=["u", "v"])

    return keyed.repartition(buckets, "bucket").select("pairs").mapInArrow(run, "u long, v long")


def _narrowed(found: DataFrame, num: int, den: int, buckets: int) -> DataFrame:
    """(rep, component, n) of the lines (rep, component, tokens) whose class has another line.

    The narrow bands chain lines that are not alike, the more the larger the corpus is, and all pairs of a class meet. A class
    above PART_ROWS lines is cut anew, by bands so wide that this hardly happens and so many that a pair at the threshold is
    missed with a probability below 1e-8. Few bands go at a time, so that their keys take little disk.
    """
    n = F.greatest(F.lit(1), F.length("tokens") - SHINGLE + 1).alias("n")
    size = cut(found.groupBy("component").agg(F.count("*").alias("all")).where(F.col("all") > signature_tree.PART_ROWS).select("component"), "large")
    if size.isEmpty():
        return found.select("rep", "component", n)
    few = maybe_broadcast(size, size.count())
    large = found.join(few, "component", "left_semi").select("rep", "tokens")
    n_bands, per_band = wide_bands(num, den) if num < den else (1, 1)

    def keys(first: int, last: int):
        def run(batches):
            for batch in (part for whole in batches for part in slices(whole)):
                reps = batch.column(0).to_numpy()
                key = signatures([t.encode("utf-8", "surrogatepass") for t in batch.column(1).to_pylist()], last, per_band, first)
                bucket, pairs = _packed(np.stack((key.ravel(), np.repeat(reps, last - first)), axis=1), buckets)
                yield pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), pa.array(pairs, pa.binary())], names=["bucket", "pairs"])
            tidy()

        return run

    met = None
    for first in range(0, n_bands, BANDS_AT_ONCE):
        one = cut(_met(large.mapInArrow(keys(first, min(n_bands, first + BANDS_AT_ONCE)), "bucket int, pairs binary"), buckets).distinct(), "wide")
        met = one if met is None else met.unionByName(one)
        release(found.sparkSession)
    again = connected_components(met)
    rest = found.join(few, "component", "left_anti").select("rep", "component", n)
    return rest.unionByName(found.select("rep", n).join(again, F.col("rep") == F.col("node")).select("rep", "component", "n"))


def hashes() -> tuple:
    """Two hashes of a line, the first Spark's xxhash64 of it."""
    import xxhash

    return partial(xxhash.xxh64_intdigest, seed=42), xxhash.xxh3_64_intdigest


def _broadcast(df: DataFrame, column: str, each: int) -> DataFrame:
    """df, broadcast if its rows, with so many bytes for every element of an array column, stay under the bound as counted."""
    rows, elements = df.agg(F.count("*"), F.coalesce(F.sum(F.size(column)), F.lit(0))).first()
    return F.broadcast(df) if 64 * rows + each * elements <= BROADCAST_BYTES else df


def repeated_lines(docs: DataFrame, num: int = 8, den: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, drop): for every document that has some, the numbers (from 0) of its lines that repeat an earlier one.

    Lines are cut at line feeds; those without a character other than ASCII blanks take no part, all others do, of any length.
    Equal lines, and lines whose sets of character shingles are alike enough (a line of fewer characters is one shingle),
    form components; the occurrence of the least id, and in it of the least number, stays. Rows without an id or a text take
    no part; rows that repeat an id count as one document.
    """
    texts = docs.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("doc"), F.col(text_col).alias("text"))
    buckets = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = cut(_signed(texts, bands(num, den), buckets), "lines")
    at = rows.where(F.col("kind") == LINES).select("doc", "line_no", "h", "g")
    place, doc_of, line_of = _places(docs.schema[id_col].dataType)
    kinds = cut(at.groupBy("h", "g").agg(F.min(place).alias("first"), F.count("*").alias("n")), "kinds")
    met = _met(rows.where(F.col("kind") == KEYS).select("bucket", "pairs"), buckets)
    stars = rows.where(F.col("kind") == STARS).select(F.col("h").alias("u"), F.col("g").alias("v"))
    candidates = cut(connected_components(stars.unionByName(met)), "candidates")
    at = cut(at, "at")
    forget(rows)  # the keys of the bands are most of it
    release(docs.sparkSession)
    # the first occurrence of every line of a class brings its text
    lines = candidates.join(kinds.groupBy("h").agg(F.min("first").alias("first")), F.col("node") == F.col("h")).select("h", "component", doc_of("first").alias("doc"), line_of("first").alias("line_no"))
    wanted = cut(lines.groupBy("doc").agg(F.collect_list(F.struct("line_no", "h", "component")).alias("wanted")), "wanted")

    def taken(parts: Column) -> Column:
        return F.transform("wanted", lambda w: F.struct(w["h"].alias("rep"), w["component"].alias("component"), F.get(parts, w["line_no"]).alias("line")))

    # the lines are cut once a text, and no row carries all of them
    found = texts.join(_broadcast(wanted, "wanted", 40), "doc").select(F.inline(F.get(F.transform(F.array(F.split("text", "\n")), taken), 0)))
    found = cut(found.where(F.xxhash64("line") == F.col("rep")).groupBy("rep").agg(F.first("component").alias("component"), F.first("line").alias("tokens")), "texts")
    release(docs.sparkSession)
    meet = meetings(cut(_narrowed(found, num, den, buckets), "classes"), 1, 10**9)
    links = links_of(found.select("rep", "tokens").join(meet, "rep"), num, den, _token_sets)
    components = connected_components(links)
    release(docs.sparkSession)
    kinds = cut(kinds.join(components, F.col("h") == F.col("node"), "left").select("h", "g", "first", "n", "component"), "kinds")
    # alone of its kind and in no component: nothing to drop
    fuzzy = kinds.where("component IS NOT NULL")
    firsts = fuzzy.groupBy("component").agg(F.min("first").alias("keep"))
    keep = fuzzy.join(firsts, "component").select("h", "g", "keep").unionByName(kinds.where("component IS NULL AND n > 1").select("h", "g", F.col("first").alias("keep")))
    keep = cut(keep.select("h", "g", doc_of("keep").alias("kept_doc"), line_of("keep").alias("kept_line")), "keep")
    drops = at.join(maybe_broadcast(keep, keep.count()), ["h", "g"]).where("doc != kept_doc OR line_no != kept_line")
    return drops.groupBy(F.col("doc").alias(id_col)).agg(F.collect_set("line_no").alias("drop"))


def _places(kind: DataType) -> tuple:
    """(place of columns doc and line_no, its doc, its line_no): places are ordered by doc and then line_no.

    Those of whole ids are one number, whose least Spark finds by hashing; the least of structs takes a sort.
    """
    if not isinstance(kind, (ByteType, ShortType, IntegerType, LongType)):
        return F.struct("doc", "line_no"), lambda c: F.col(c)["doc"], lambda c: F.col(c)["line_no"]
    lines = F.lit(2**31).cast("decimal(10,0)")
    place = F.col("doc").cast("decimal(19,0)") * lines + F.col("line_no").cast("decimal(10,0)")
    return place, lambda c: ((F.col(c) - F.pmod(F.col(c), lines)) / lines).cast(kind), lambda c: F.pmod(F.col(c), lines).cast("int")


def _token_sets(column) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every line; short lines are hashed together."""
    lines = [t.encode("utf-8", "surrogatepass") for t in column.to_pylist()]
    parts: list[list[np.ndarray]] = [[] for _ in lines]
    for run in _runs(lines):
        found, starts = _hashes_of(run)
        for (i, _), lo, hi in zip(run, starts, np.append(starts[1:], len(found)), strict=True):
            parts[i].append(found[lo:hi])
    sets = []
    for some in parts:
        h = np.sort(some[0] if len(some) == 1 else np.concatenate(some))
        sets.append(h[np.concatenate(([True], h[1:] != h[:-1]))])
    return sets


def drop_repeated(docs: DataFrame, num: int = 8, den: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, texts without their repeated lines (all else as it is), with two columns more: _lines, _dropped.

    Where docs has columns of these names, the new ones get more underscores; they are the last two.
    """
    own, dropped = free_name(docs, "_id"), free_name(docs, "_numbers")
    drops = cut(repeated_lines(docs, num, den, id_col, text_col).toDF(own, dropped), "drops")
    few = _broadcast(drops, dropped, 8)
    text = docs[text_col]

    def kept(parts: Column) -> Column:
        at = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col(dropped))
        return F.array_join(F.transform(at, lambda i: F.get(parts, i)), "\n")

    # a lambda's body is evaluated for each element: the lines are bound to a variable, or they would be cut anew for every line
    left = F.when(F.col(dropped).isNull(), text).otherwise(F.get(F.transform(F.array(F.split(text, "\n")), kept), 0))
    lines, gone = free_name(docs, "_lines"), free_name(docs, "_dropped")
    joined = docs.join(few, docs[id_col] == few[own], "left")
    n_lines = F.coalesce(F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1, F.lit(0))
    counts = [n_lines.cast("long").alias(lines), F.coalesce(F.when(F.col(dropped).isNotNull(), F.size(dropped)), F.lit(0)).cast("long").alias(gone)]
    return joined.select(*[left.alias(c) if c == text_col else docs[c] for c in docs.columns], *counts)
