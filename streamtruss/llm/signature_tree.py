"""N-gram Jaccard join by signature trees.

Every document becomes the set of its word shingles. Documents that may link meet in blocks: bands of minimum hashes,
as many and as wide as leave a link at the threshold unmet with a probability below 1e-8, join documents to
candidate classes. In each class (or pair of parts of a large one) the distinct sets get a tree whose nodes hold the
bitmap of all tokens below them and the range of sizes; two trees are traversed together, a pair of nodes is
left when its sizes or its common bits rule out the overlap that the threshold asks for, and what remains is compared
exactly. Links leave as the spanning forest that distributed union-find takes.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.common import cut, free_name, groups, maybe_broadcast, mix, shingle_sets, slices, steps, tidy, words_of
from streamtruss.llm.components import connected_components

#: Probability with which a pair at the threshold shares no band, at most.
MISS = 1e-8
#: Sets to a part of a class.
PART_ROWS = 1_024
#: Sets that are compared without a tree.
FEW = 6
FAN_OUT = 4


def bands(num: int, den: int) -> tuple[int, int]:
    """(bands, hashes to a band): the widest bands of which 64 at most keep the miss below MISS."""
    for width in range(16, 0, -1):
        n = math.ceil(math.log(MISS) / math.log(1 - (num / den) ** width))
        if n <= 64:
            return n, width
    return n, 1


def _min_hashes(tokens: np.ndarray, factors: np.ndarray) -> np.ndarray:
    h = (tokens >> np.uint64(32)).astype(np.uint32)
    out = np.full(len(factors), 0xFFFFFFFF, dtype=np.uint32)
    for lo in range(0, len(h), 512):
        np.minimum(out, (factors[:, None] * h[None, lo : lo + 512]).min(axis=1), out=out)
    return out


class Tree:
    """Nodes over sets of 64-bit tokens: OR of the bitmaps, least and greatest size, most tokens that share a bit."""

    def __init__(self, sets: list[np.ndarray]):
        self.sets = sets
        bits = 1 << max(8, min(15, int(8 * np.median([len(s) for s in sets])).bit_length()))
        self.bits = bits
        self.build(bits)

    def build(self, bits: int) -> None:
        level = []
        for i in sorted(range(len(self.sets)), key=lambda i: int(self.sets[i][0])):  # near copies mostly share it
            marks = np.zeros(bits, dtype=bool)
            marks[(self.sets[i] & np.uint64(bits - 1)).astype(np.int64)] = True
            n = len(self.sets[i])
            level.append((int.from_bytes(np.packbits(marks).tobytes(), "big"), n, n, n - int(marks.sum()), i, None))
        while len(level) > 1:
            up = []
            for at in range(0, len(level), FAN_OUT):
                below = level[at : at + FAN_OUT]
                both = 0
                for node in below:
                    both |= node[0]
                up.append((both, min(n[1] for n in below), max(n[2] for n in below), max(n[3] for n in below), -1, below))
            level = up
        self.root = level[0]


def join_trees(s: Tree, t: Tree, num: int, den: int) -> list[tuple[int, int]]:
    """Spanning forest of the links between the sets of s and t (the same tree for its own pairs)."""
    if s is not t and s.bits != t.bits:
        bits = max(s.bits, t.bits)
        s.build(bits)
        t.build(bits)
    same = s is t
    shift = 0 if same else len(s.sets)
    parent = list(range(shift + len(t.sets)))

    def find(a: int) -> int:
        while parent[a] != a:
            parent[a] = parent[parent[a]]
            a = parent[a]
        return a

    left: dict[int, frozenset] = {}
    right = left if same else {}
    edges = []
    stack = [(s.root, t.root)]
    while stack:
        m, n = stack.pop()
        if m[2] * den < num * n[1] or n[2] * den < num * m[1]:
            continue
        need = -(-num * (m[1] + n[1]) // (num + den))
        if m is not n and (m[0] & n[0]).bit_count() + min(m[3], n[3]) < need:
            continue
        if m[5] is None and n[5] is None:
            i, j = m[4], n[4]
            if m is n and same:
                continue
            a, b = find(i), find(j + shift)
            if a == b:
                continue
            if (x := left.get(i)) is None:
                x = left[i] = frozenset(s.sets[i].tolist())
            if (y := right.get(j)) is None:
                y = right[j] = frozenset(t.sets[j].tolist())
            both = len(x & y)
            if den * both >= num * (len(x) + len(y) - both):
                parent[max(a, b)] = min(a, b)
                edges.append((i, j))
        elif m is n and same:
            below = m[5]
            stack.extend((below[i], below[j]) for i in range(len(below)) for j in range(i, len(below)))
        elif n[5] is None or m[5] is not None and m[2] - m[1] + len(m[5]) >= n[2] - n[1] + len(n[5]):
            stack.extend((x, n) for x in m[5])
        else:
            stack.extend((m, y) for y in n[5])
    return edges


def join_few(sets: list[np.ndarray], num: int, den: int) -> list[tuple[int, int]]:
    """join_trees of a few sets with themselves: one node each, so that only sizes can rule a pair out."""
    label, edges = list(range(len(sets))), []
    for j in range(1, len(sets)):
        for i in range(j):
            m, n = len(sets[i]), len(sets[j])
            if label[i] == label[j] or m * den < num * n or n * den < num * m:
                continue
            both = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
            if den * both >= num * (m + n - both):
                edges.append((i, j))
                label = [label[i] if x == label[j] else x for x in label]
    return edges


def _sets(docs: DataFrame, width: int, schema: str, make) -> DataFrame:
    """make(ids, sets) gives the columns of schema for each run of documents (id, text)."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, 1024)):
            ids, texts = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_pylist()
            for at, some in steps(texts):
                words, first = words_of(some)
                sets = [shingle_sets(words[a:b], width) for a, b in zip(first, first[1:], strict=False)]
                for columns in make(ids[at : at + len(some)], sets):
                    yield pa.RecordBatch.from_arrays([pa.array(c) if not isinstance(c, pa.Array) else c for c in columns], names=names)
        tidy()

    return docs.mapInArrow(run, schema)


def near_duplicates(docs: DataFrame, width: int = 5, num: int = 8, den: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_shingles, component_id) of every row.

    Two documents link when den * common shingles >= num * all shingles of both. Words are [^\\x20\\x09-\\x0D]+ with A-Z
    lower-cased; a text of fewer words than width has its whole sequence as one shingle; null and empty
    texts have none and link with nothing. component_id is the smallest id reachable, itself included. Rows without an
    id link with nothing and keep a null component; repeated ids count as one document when they link; ids may be of any
    type that can be ordered; an empty table gives no rows.
    """
    n_bands, per_band = bands(num, den)
    factors = (mix(np.arange(1, n_bands * per_band + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)).astype(np.uint32)) | np.uint32(1)
    whole = docs.schema[id_col].dataType.typeName() in ("byte", "short", "integer", "long")
    key = F.col(id_col).cast("long") if whole else F.when(F.col(id_col).isNotNull(), F.xxhash64(id_col))
    base = docs.select(key.alias("id"), F.col(text_col).alias("text"))

    def signatures(ids, sets):
        known = np.array([i is not None and i == i for i in ids], dtype=bool)
        plain = np.array([int(i) if ok else 0 for i, ok in zip(ids, known, strict=True)], dtype=np.int64)
        with np.errstate(over="ignore"):
            sums = np.array([mix(s).sum(dtype=np.uint64) for s in sets], dtype=np.uint64)
        keys, owners = [np.zeros(0, dtype=np.uint64)], [np.zeros(0, dtype=np.int64)]
        seed = np.arange(n_bands, dtype=np.uint64)
        for s, i, ok in zip(sets, plain, known, strict=True):
            if len(s) and ok:
                low = _min_hashes(s, factors).reshape(n_bands, per_band).astype(np.uint64)
                h = mix(seed + np.uint64(1))
                with np.errstate(over="ignore"):
                    for c in range(per_band):
                        h = mix(h * np.uint64(0x9E3779B97F4A7C15) + low[:, c])
                keys.append(h)
                owners.append(np.full(n_bands, i))
        yield pa.array(plain, mask=~known), np.array([len(s) for s in sets], dtype=np.int64), sums.view(np.int64), np.zeros(len(sets), dtype=np.int8)
        key, owner = np.concatenate(keys), np.concatenate(owners)
        # those that meet here already become one star, of which only the centre goes on
        order = np.lexsort((owner, key))
        key, owner = key[order], owner[order]
        fresh = np.concatenate(([True], key[1:] != key[:-1])) if len(key) else np.zeros(0, dtype=bool)
        centre = owner[fresh][np.cumsum(fresh) - 1] if len(key) else owner
        yield owner[fresh], np.zeros(int(fresh.sum()), dtype=np.int64), key[fresh].view(np.int64), np.full(int(fresh.sum()), 1, dtype=np.int8)
        stars = np.unique(np.stack((owner[~fresh], centre[~fresh])), axis=1) if len(key) else np.zeros((2, 0), dtype=np.int64)
        stars = stars[:, stars[0] != stars[1]]
        yield stars[0], np.zeros(stars.shape[1], dtype=np.int64), stars[1], np.full(stars.shape[1], 2, dtype=np.int8)

    rows = cut(_sets(base, width, "id long, n long, h long, kind byte", signatures), "signatures")
    sizes = rows.where("kind = 0").select("id", "n", F.col("h").alias("set_hash"))
    met = rows.where("kind = 2").select(F.col("id").alias("u"), F.col("h").alias("v"))
    candidates = connected_components(met.unionByName(star_edges(rows.where("kind = 1").select("h", "id"))))

    # one document for each distinct set of a class; sets that occur with several documents link these outright
    members = candidates.join(sizes.where("n > 0").distinct(), F.col("node") == F.col("id")).select("id", "component", "n", "set_hash")
    members = cut(members, "members")
    classes = members.groupBy("component", "n", "set_hash").agg(F.min("id").alias("rep"))
    equal = members.join(classes, ["component", "n", "set_hash"]).where("id != rep").select(F.col("id").alias("u"), F.col("rep").alias("v"))
    meet = cut(meetings(classes, num, den), "meet")
    reps = cut(meet.select(F.col("rep").alias("id")).distinct(), "reps")
    wanted = base.join(maybe_broadcast(reps, reps.count()), "id", "left_semi")
    sets = _sets(wanted, width, "rep long, tokens binary", lambda ids, sets: [(np.array(ids, dtype=np.int64), pa.array([s.tobytes() for s in sets], pa.binary()))])
    links = links_of(sets.join(maybe_broadcast(meet, meet.count()), "rep"), num, den, lambda column: [np.frombuffer(t, dtype=np.uint64) for t in column.to_pylist()])
    components = connected_components(links.unionByName(equal))
    out = sizes.join(components, F.col("id") == F.col("node"), "left")
    out = out.select("id", F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component_id"))
    if whole:
        return out.withColumnRenamed("id", id_col) if id_col != "id" else out
    names = cut(docs.select(F.col(id_col).alias("own"), key.alias("id")).distinct(), "ids")
    least = out.select("id", "component_id").distinct().join(names, "id").groupBy("component_id").agg(F.min("own").alias("least"))
    of = out.groupBy("id").agg(F.max("n_shingles").alias("n_shingles"), F.min("component_id").alias("component_id")).join(least, "component_id", "left").select(F.col("id").alias("of"), "n_shingles", "least")
    every = docs.select(F.col(id_col).alias("own"), key.alias("key")).join(of, F.col("key").eqNullSafe(F.col("of")), "left")
    return every.select(F.col("own").alias(id_col), "n_shingles", F.col("least").alias("component_id"))


def star_edges(rows: DataFrame) -> DataFrame:
    """(u, v): of rows (h, id), every id of a key with the key's least; keys of one id give none.

    Each key is met by a combining aggregate; only members of keys with three ids or more are met again.
    """
    found = rows.groupBy("h").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.count("*").alias("c")).where("lo != hi")
    many = found.where("c > 2").select("h", "lo")
    first = found.select(F.col("hi").alias("u"), F.col("lo").alias("v"))
    return first.unionByName(rows.join(many, "h").where("id != lo").select(F.col("id").alias("u"), F.col("lo").alias("v")))


def meetings(classes: DataFrame, num: int, den: int) -> DataFrame:
    """(rep, pair, side): which sets of a class (component, n, rep) meet in which task.

    A class of PART_ROWS sets at most is one part. A larger one is cut by size and salt; parts meet whose sizes may link: a
    size class reaches two further at most.
    """
    count = classes.groupBy("component").agg(F.count("*").alias("all")).where(F.col("all") > 1)
    log = F.floor(F.log(F.col("n").cast("double")) / math.log(den / num))
    placed = classes.join(count, "component").withColumn("parts", F.ceil(F.col("all") / PART_ROWS)).withColumn("size_class", F.when(F.col("parts") > 1, log).otherwise(F.lit(0).cast("long"))).withColumn("salt", F.pmod(F.xxhash64("rep"), F.col("parts")))
    placed = cut(placed.select("rep", "component", "size_class", "salt"), "placed")
    part = placed.select("component", "size_class", "salt").distinct()
    other = part.toDF("component", "size_class_", "salt_")
    pairs = part.join(other, "component").where("size_class_ BETWEEN size_class AND size_class + 2 AND (size_class_ > size_class OR salt_ >= salt)")
    pairs = pairs.withColumn("pair", F.xxhash64("component", "size_class", "salt", "size_class_", "salt_"))
    one = F.col("size_class").eqNullSafe(F.col("size_class_")) & (F.col("salt") == F.col("salt_"))
    sides = pairs.select("component", "size_class", "salt", "pair", F.when(one, 0).otherwise(1).alias("side")).unionByName(pairs.where(~one).select("component", F.col("size_class_").alias("size_class"), F.col("salt_").alias("salt"), "pair", F.lit(2).alias("side")))
    return placed.join(sides, ["component", "size_class", "salt"]).select("rep", "pair", "side")


def links_of(sets: DataFrame, num: int, den: int, tokens_of) -> DataFrame:
    """(u, v): a spanning forest of the links in every meeting, by signature trees; sets has (rep, tokens, pair, side).

    tokens_of makes the sorted distinct tokens of every row from the column of tokens.
    """

    def run(batches):
        us: list[int] = []
        vs: list[int] = []

        def out() -> pa.RecordBatch:
            done = pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], names=["u", "v"])
            us.clear()
            vs.clear()
            return done

        for g in groups(batches, "pair"):
            if len(us) > 10_000:
                yield out()
            side, rep = g.column("side").to_numpy(), g.column("rep").to_numpy()
            tokens = tokens_of(g.column("tokens"))
            own, one, two = (np.flatnonzero(side == s) for s in range(3))
            if len(own) > 1:
                few = [tokens[i] for i in own]
                tree = None if len(own) <= FEW else Tree(few)
                for i, j in join_few(few, num, den) if tree is None else join_trees(tree, tree, num, den):
                    us.append(int(rep[own[i]]))
                    vs.append(int(rep[own[j]]))
            if len(one) and len(two):
                for i, j in join_trees(Tree([tokens[i] for i in one]), Tree([tokens[i] for i in two]), num, den):
                    us.append(int(rep[one[i]]))
                    vs.append(int(rep[two[j]]))
        yield out()
        tidy()

    partitions = int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return sets.repartition(partitions, "pair").sortWithinPartitions("pair").mapInArrow(run, "u long, v long")


def keep_one(docs: DataFrame, id_col: str = "doc_id", **how) -> DataFrame:
    """The rows of docs whose id is the smallest of its component, all columns as they are; rows without an id stay."""
    mark = free_name(docs, "_gone")
    gone = near_duplicates(docs, id_col=id_col, **how).where(F.col(id_col) != F.col("component_id")).select(F.col(id_col).alias(mark)).distinct()
    gone = cut(gone, "gone")
    return docs.join(maybe_broadcast(gone, gone.count()), docs[id_col] == gone[mark], "left_anti")
