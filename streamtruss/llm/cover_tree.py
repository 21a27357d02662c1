"""Embedding near-dedup: cover trees and their dual traversal, with exact links at a threshold of cosine.

Distinct vectors go to the nearest of some pivots and, if a pivot draws too many, to one of its parts; each such block
gets a tree of nested levels whose radii halve. Pairs of blocks, and of nodes, further apart than their covering
radii and the threshold's distance are pruned; of the rest all members are compared. Links leave a task as counts and as
a spanning forest, so that a group of near copies never becomes all its pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.common import cut, groups, maybe_broadcast
from streamtruss.llm.components import connected_components
from streamtruss.llm.topk import _matrix, usable

#: Vectors to a block, and blocks at most (beyond it blocks grow): pivots and the table of block pairs stay small.
BLOCK_ROWS, MOST_BLOCKS = 8_192, 2_048
#: Radii of the levels below the root; wider ones prune nothing at the thresholds in use.
RADII = (0.5, 0.25, 0.125, 0.0625)
SLACK = 1e-9
#: More than the error of a product of unit vectors in single precision.
ROUNDING = 1e-4
#: Member pairs compared in one product.
PRODUCT = 4_000_000


def _distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of unit vectors."""
    return np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (a @ b.T)))


class Node:
    """Members of a node, the first of which is its centre, and its covering radius; children are made when asked for."""

    def __init__(self, x: np.ndarray, members: np.ndarray, level: int, radius: float | None = None):
        self.x, self.members, self.level, self._children = x, members, level, None
        if radius is None:
            radius = float(_distance(x[members[:1]], x[members]).max()) if len(members) > 1 else 0.0
        self.radius = radius

    @property
    def children(self) -> list[Node]:
        if self._children is None:
            level = self.level
            while level < len(RADII) and self.radius <= RADII[level]:
                level += 1
            split = level < len(RADII) and len(self.members) > 32
            self._children = [Node(self.x, cell, level + 1) for cell in _net(self.x, self.members, RADII[level])] if split else []
        return self._children


def _net(x: np.ndarray, members: np.ndarray, radius: float) -> list[np.ndarray]:
    """Cells of a greedy net: members within about radius of the centre, which comes first; centres are further apart."""
    least = np.float32(1.0 - radius * radius / 2.0)
    x = x[members].astype(np.float32)
    centres = np.empty(len(members), dtype=np.int64)
    count, cells = 0, []
    for lo in range(0, len(members), 1024):
        part = np.arange(lo, min(lo + 1024, len(members)))
        left = part
        if count:
            dot = x[part] @ x[centres[:count]].T
            near = dot.argmax(axis=1)
            inside = dot[np.arange(len(part)), near] >= least
            order = np.argsort(near[inside], kind="stable")
            for at, some in zip(*_runs(near[inside][order], part[inside][order]), strict=True):
                cells[at].append(some)
            left = part[~inside]
        if not len(left):
            continue
        close = x[left] @ x[left].T >= least
        free = np.ones(len(left), dtype=bool)
        for i in range(len(left)):
            if free[i]:
                took = free & close[i]
                free &= ~took
                free[i] = took[i] = False
                centres[count] = left[i]
                count += 1
                cells.append([left[i : i + 1], left[took]])
    return [members[np.concatenate(c)] for c in cells]


def _runs(keys: np.ndarray, values: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
    if not len(keys):
        return [], []
    cuts = np.flatnonzero(np.diff(keys)) + 1
    return keys[np.concatenate(([0], cuts))].tolist(), np.split(values, cuts)


def first_level(x: np.ndarray) -> list[Node]:
    """The nodes below the root of a tree over the rows of x (unit vectors)."""
    return [Node(x, cell, 1) for cell in _net(x, np.arange(len(x)), RADII[0])] if len(x) else []


class Links:
    """Counts of links by row, and a spanning forest of them."""

    def __init__(self, n: int, m: int):
        self.left, self.right = np.zeros(n, dtype=np.int64), np.zeros(m, dtype=np.int64)
        self.edges: list[tuple[np.ndarray, np.ndarray]] = []

    def add(self, a: np.ndarray, b: np.ndarray, linked: np.ndarray, wa: np.ndarray, wb: np.ndarray) -> None:
        """linked: which of rows a (left) link which of rows b (right)."""
        rows, cols = np.flatnonzero(linked.any(axis=1)), np.flatnonzero(linked.any(axis=0))
        if not len(rows):
            return
        a, b, linked = a[rows], b[cols], linked[np.ix_(rows, cols)]
        self.left[a] += linked @ wb[b]
        self.right[b] += linked.T @ wa[a]
        # least reachable column of each row and column, by sweeps over the product
        far = len(cols)
        at = np.arange(far)
        while True:
            row = np.where(linked, at, far).min(axis=1)
            new = np.where(linked, row[:, None], far).min(axis=0)
            if (new == at).all():
                break
            at = new
        self.edges.append((a, b[row]))
        again = at != np.arange(far)
        first = linked.argmax(axis=0)
        self.edges.append((a[first[again]], b[again]))


def dual(x: np.ndarray, y: np.ndarray, s: list[Node], t: list[Node], same: bool, cosine: float, wx: np.ndarray, wy: np.ndarray) -> Links:
    """All links between the members of nodes s (rows of x) and t (rows of y); with same, of one tree with itself.

    Pruning takes products in single precision with room for their error; whatever it lets pass is compared in double.
    """
    reach = np.sqrt(2.0 - 2.0 * cosine) + SLACK
    out = Links(len(x), len(y))
    x32, y32 = x.astype(np.float32), y.astype(np.float32)

    def compare(a: np.ndarray, b: np.ndarray, inner: bool) -> None:
        linked = x[a] @ y[b].T >= cosine
        if inner:
            linked &= a[:, None] < b[None, :]
        out.add(a, b, linked, wx, wy)

    def chunks(a: np.ndarray, b: np.ndarray, inner: bool) -> None:
        step = max(1, PRODUCT // len(b))
        for lo in range(0, len(a), step):
            compare(a[lo : lo + step], b, inner)

    def meet(us: list, vs: list) -> None:
        a, b = np.concatenate([n.members for n in us]), np.concatenate([n.members for n in vs])
        below = [[c for n in ns for c in (n.children or [n])] for ns in (us, vs)]
        if len(a) * len(b) > PRODUCT and (len(below[0]) > len(us) or len(below[1]) > len(vs)):
            stack.append((*below, False))
        else:
            chunks(a, b, False)

    stack = [(s, t, same)]
    while stack:
        left, right, inner = stack.pop()
        la, lb = np.array([n.members[0] for n in left]), np.array([n.members[0] for n in right])
        singles_a, singles_b = np.array([len(n.members) == 1 for n in left]), np.array([len(n.members) == 1 for n in right])
        ra, rb = np.array([n.radius for n in left]), np.array([n.radius for n in right])
        ra[~singles_a] += SLACK  # wide even where all members are equal
        step = max(1, PRODUCT // len(right))
        for lo in range(0, len(left), step):
            hi = min(len(left), lo + step)
            dot = x32[la[lo:hi]] @ y32[lb].T
            # two single vectors need the threshold itself; with wider nodes the distance less both radii must be in reach
            some = ra[lo:hi] > 0
            i, j = np.nonzero(dot >= np.float32(cosine - ROUNDING))
            keep = ~some[i] & singles_b[j]
            i, j = [i[keep] + lo], [j[keep]]
            for rows, cols in ((np.flatnonzero(some), np.arange(len(lb))), (np.flatnonzero(~some), np.flatnonzero(~singles_b))):
                if len(rows) and len(cols):
                    far = (ra[lo + rows, None] + rb[None, cols] + reach).astype(np.float32)
                    p, q = np.nonzero(dot[np.ix_(rows, cols)] >= np.float32(1.0 - ROUNDING) - far * far / 2)
                    i.append(rows[p] + lo)
                    j.append(cols[q])
            i, j = np.concatenate(i), np.concatenate(j)
            if inner:
                i, j = i[i <= j], j[i <= j]
            order = np.lexsort((j, i))
            i, j = i[order], j[order]
            one = singles_a[i] & singles_b[j]
            if one.any():
                a, b = la[i[one]], lb[j[one]]
                go = np.einsum("ij,ij->i", x[a], y[b]) >= cosine
                if inner:
                    go &= a != b
                a, b = a[go], b[go]
                np.add.at(out.left, a, wy[b])
                np.add.at(out.right, b, wx[a])
                out.edges.append((a, b))
            # a node of several members meets all nodes near it at once, by members where these are few, else by its children
            i, j = i[~one], j[~one]
            wide = ~singles_a[i]
            for at, others in zip(*_runs(i[wide], j[wide]), strict=True):
                u = left[at]
                if inner and at in others:
                    others = others[others != at]
                    if u.children and len(u.members) ** 2 > PRODUCT:
                        stack.append((u.children, u.children, True))
                    else:
                        chunks(u.members, u.members, True)
                if len(others):
                    meet([u], [right[q] for q in others])
            order = np.argsort(j[~wide], kind="stable")
            for at, others in zip(*_runs(j[~wide][order], i[~wide][order]), strict=True):
                meet([left[q] for q in others], [right[at]])
    return out


def near_duplicates(vectors: DataFrame, cosine: float = 0.9, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(id, n_links, component_id, kept) of every row.

    Two rows link when their cosine in double precision is at least the threshold; n_links counts the other rows
    linked, component_id is the smallest id reachable, kept says that it is the row's own. Null vectors, zero vectors and
    those with null or non-finite components link with nothing, nor do rows without an id; vectors of unlike length
    count as filled up with zeros; equal vectors are compared once and counted as often as they occur; an
    empty table gives no rows.
    """
    rows = vectors.select(F.col(id_col).alias("id"), F.transform(vec_col, lambda v: v.cast("double")).alias("x"))
    fit = F.col("id").isNotNull() & usable("x") & F.exists("x", lambda v: v != 0)
    classes = cut(rows.where(fit).groupBy("x").agg(F.min("id").alias("rep"), F.count("*").alias("copies")), "vectors")
    n = classes.count()
    size = max(BLOCK_ROWS, -(-n // MOST_BLOCKS))
    pivots = classes.orderBy(F.xxhash64("rep"), "rep").limit(max(1, -(-n // size))).select("x").toPandas()["x"]
    width = max([1, *map(len, pivots)])
    p = _unit(np.array([np.pad(v, (0, width - len(v))) for v in pivots] or np.zeros((0, 1))))

    def place(batches):
        for batch in batches:
            x = _unit(_matrix(pa.chunked_array([batch.column(0)]), width))[:, :width]
            cell, d = [np.zeros(0, dtype=np.int64)], [np.zeros(0)]
            for lo in range(0, len(x), 4096):
                far = _distance(x[lo : lo + 4096], p)
                cell.append(far.argmin(axis=1))
                d.append(far.min(axis=1))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(np.concatenate(cell), pa.int64()), pa.array(np.concatenate(d))], names=["x", "rep", "copies", "cell", "away"])

    placed = classes.mapInArrow(place, "x array<double>, rep long, copies long, cell long, away double")
    cells = placed.groupBy("cell").agg(F.count("*").alias("n"), F.max("away").alias("r"), F.max(F.size("x")).alias("w")).collect() if n else []  # one row a pivot
    parts = [(c["cell"], -(-c["n"] // size), c["r"] + (4.0 if c["w"] > width else 0.0)) for c in cells]
    blocks = [(c, k, r) for c, k, r in parts for k in range(k)]
    reach = np.sqrt(2.0 - 2.0 * cosine) + SLACK
    spark = vectors.sparkSession

    def near(batches):
        """Which blocks a block meets: itself and those after it whose members may be in reach."""
        at = np.array([b[0] for b in blocks], dtype=np.int64)
        part = np.array([b[1] for b in blocks], dtype=np.int64)
        r = np.array([b[2] for b in blocks])
        for batch in batches:
            for i in batch.column(0).to_pylist():
                j = np.flatnonzero(_distance(p[at[i : i + 1]], p[at[i:]])[0] <= r[i] + r[i:] + reach) + i
                other = j[j != i]
                own = np.full(len(j), i)
                pair = np.concatenate((i * len(blocks) + j, i * len(blocks) + other))
                side = np.concatenate((np.where(j == i, 0, 1), np.full(len(other), 2)))
                which = np.concatenate((own, other))
                yield pa.RecordBatch.from_arrays([pa.array(at[which]), pa.array(part[which]), pa.array(pair), pa.array(side.astype(np.int32))], names=["cell", "part", "pair", "side"])

    table = cut(spark.range(0, len(blocks), 1, max(1, min(len(blocks), 64))).mapInArrow(near, "cell long, part long, pair long, side int"), "pairs")
    met = table.count()
    splits = spark.createDataFrame([(c, k) for c, k, _ in parts], "cell long, parts long")  # at most one row a pivot
    split = placed.join(F.broadcast(splits), "cell").withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts"))).withColumn("block", F.xxhash64("cell", "part"))

    def level(batches):
        for g in groups(batches, "block"):
            x = _unit(_matrix(g.column("x"), int(np.diff(g.column("x").combine_chunks().offsets.to_numpy()).max(initial=1))))
            node, radius = np.zeros(len(x), dtype=np.int64), np.zeros(len(x))
            lead = np.zeros(len(x), dtype=np.int32)
            for k, n in enumerate(first_level(x)):
                node[n.members], radius[n.members] = k, n.radius
                lead[n.members[0]] = 1
            columns = {c: g.column(c).combine_chunks() for c in ("cell", "part", "rep", "copies", "x")}
            yield pa.RecordBatch.from_arrays([*columns.values(), pa.array(node), pa.array(radius), pa.array(lead)], names=[*columns, "node", "radius", "lead"])

    tree_schema = "cell long, part long, rep long, copies long, x array<double>, node long, radius double, lead int"
    trees = cut(split.repartition(max(1, min(len(blocks), 4096)), "block").sortWithinPartitions("block").mapInArrow(level, tree_schema), "trees")
    meet = trees.join(maybe_broadcast(table, met), ["cell", "part"]).select("pair", "side", "rep", "copies", "x", "node", "radius", "lead")

    def nodes(g: pa.Table, x: np.ndarray, rows: np.ndarray) -> list[Node]:
        """The first level of one side, as it was made with its block."""
        node, radius, lead = (g.column(c).to_numpy()[rows] for c in ("node", "radius", "lead"))
        order = np.lexsort((-lead, node))
        mine = x[rows]
        return [Node(mine, some, 1, float(radius[some[0]])) for some in _runs(node[order], order)[1]]

    def run(batches):
        for g in groups(batches, "pair"):
            side, rep, copies = (g.column(c).to_numpy() for c in ("side", "rep", "copies"))
            x = _unit(_matrix(g.column("x"), int(np.diff(g.column("x").combine_chunks().offsets.to_numpy()).max(initial=1))))
            same = not side[0]
            one = np.arange(len(x)) if same else np.flatnonzero(side == 1)
            two = one if same else np.flatnonzero(side == 2)
            if not len(one) or not len(two):
                continue
            s = nodes(g, x, one)
            links = dual(x[one], x[two], s, s if same else nodes(g, x, two), same, cosine, copies[one], copies[two])
            a = np.concatenate([np.zeros(0, dtype=np.int64), *[e[0] for e in links.edges]])
            b = np.concatenate([np.zeros(0, dtype=np.int64), *[e[1] for e in links.edges]])
            u, v = rep[one][a], rep[two][b]
            ids, counts = np.concatenate((rep[one], rep[two])), np.concatenate((links.left, links.right))
            some = counts > 0
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v), pa.nulls(len(u), pa.int64())], names=["u", "v", "n"])
            yield pa.RecordBatch.from_arrays([pa.array(ids[some]), pa.nulls(int(some.sum()), pa.int64()), pa.array(counts[some])], names=["u", "v", "n"])

    found = cut(meet.repartition(max(1, min(met, 4096)), "pair").sortWithinPartitions("pair").mapInArrow(run, "u long, v long, n long"), "links")
    joined = connected_components(found.where("v IS NOT NULL"))
    counts = found.where("n IS NOT NULL").groupBy("u").agg(F.sum("n").alias("n"))
    of_class = classes.join(counts, F.col("rep") == F.col("u"), "left").join(joined, F.col("rep") == F.col("node"), "left")
    of_class = of_class.select("x", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    out = rows.withColumn("key", F.when(fit, F.col("x"))).join(of_class.withColumnRenamed("x", "key"), "key", "left")
    component = F.coalesce("component_id", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("id") == component).alias("kept"))


def _unit(x: np.ndarray) -> np.ndarray:
    size = np.abs(x).max(axis=1, initial=0.0)[:, None]
    x = x / np.where(size > 0, size, 1.0)
    norm = np.sqrt((x * x).sum(axis=1))[:, None]
    return x / np.where(norm > 0, norm, 1.0)
