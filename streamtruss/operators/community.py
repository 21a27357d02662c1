"""Communities: the maximal truss of a window if it covers the query vertices, at one position or at every slide."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators import bounds, bulk, layers, lifetime, live, region, trussness, windowing
from streamtruss.operators.peel import check_thresholds, truss
from streamtruss.operators.triangles import FEW, alive, around, delta_triples, edges_of, list_triples, supports
from streamtruss.plans.durable import cut, forget

METHODS = ("full", "layered", "index")
OPTIONS = ("bounds", "region", "lifetime")


def covers(edges: DataFrame, q: list[int]) -> bool:
    """Whether every query vertex is an end of an edge; an empty list is covered."""
    wanted = set(q)
    if not wanted:
        return True
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).where(F.col("v").isin(list(wanted)))
    return ends.agg(F.count_distinct("v")).first()[0] == len(wanted)


def connected(edges: DataFrame, q: list[int], over: str = "weak") -> DataFrame:
    """The part of a truss that joins the first query vertex: over shared vertices ("weak") or shared triangles ("triangle")."""
    start = edges.where(F.col("src").isin(q[:1]) | F.col("dst").isin(q[:1]))
    if over == "triangle":
        return region.closure(edges, start, 0, 0)
    seen = cut(start, "seen")
    while True:
        ends = seen.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
        more = edges.join(ends.withColumnRenamed("v", "src"), "src", "left_semi").unionByName(edges.join(ends.withColumnRenamed("v", "dst"), "dst", "left_semi")).select("src", "dst").distinct()
        more = cut(more, "seen")
        if more.count() == seen.count():
            return seen
        seen = more


def search(edges: DataFrame, q: list[int], kc: int, kf: int, connected_by: str | None = None, endgame: int | None = None) -> DataFrame:
    """(src, dst) of the maximal truss, no rows if a query vertex isn't in it. Runs jobs when called."""
    found = cut(truss(edges, kc, kf, endgame=endgame), "truss")
    if not covers(found, q):
        return found.limit(0)
    if connected_by and q:
        found = connected(found, q, connected_by)
        return found if covers(found, q) else found.limit(0)
    return found


def ktruss_undirected(edges: DataFrame, k: int, by: tuple = (), endgame: int | None = None) -> DataFrame:
    """(lo, hi) of the undirected k-truss: both directions of every edge are peeled with kc = kf = k."""
    check_thresholds(k, k)
    both = edges.select(*by, "src", "dst").unionByName(edges.select(*by, F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src != dst").distinct()
    found = truss(both.withColumns({"kc": F.lit(k), "kf": F.lit(k)}), by=by, endgame=endgame) if by else truss(both, k, k, endgame=endgame)
    return found.select(*by, F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi")).distinct()


def _checked(method: str, opts: tuple, kc: int, kf: int) -> None:
    check_thresholds(kc, kf)
    if method not in METHODS or set(opts) - set(OPTIONS):
        raise ValueError(f"methods are {METHODS}, options {OPTIONS}")
    if method != "full" and opts:
        raise ValueError("options go with the full method alone")


class Monitor:
    """One method's state from slide to slide, in tables; step() gives the community of a slide, to be read before the next step.

    The state is the window's edges, its triangles with arrivals, the supports, and what the method adds. A slide reads the
    arrivals of its stride, lists the triangles around them alone, and repairs what they or what expired have touched.
    Every method gives the same edges. work has, for each slide, the rows that each part of it looked at; tables() and
    restore() move the state between processes.
    """

    KEPT = ("edges", "triples", "sup", "layers", "index", "slots", "community")

    def __init__(self, arrivals: DataFrame, tau: int, beta: int, kc: int, kf: int, method: str = "full", opts: tuple = (), endgame: int | None = None):
        _checked(method, opts, kc, kf)
        windowing.check_window(tau, beta)
        self.arrivals, self.tau, self.beta, self.kc, self.kf = arrivals, tau, beta, kc, kf
        self.method, self.opts, self.endgame = method, set(opts), endgame
        self.edges = self.triples = self.sup = self.layers = self.index = self.slots = self.community = None
        self.work: dict[int, dict[str, int]] = {}
        self.slide_id: int | None = None
        self.late: DataFrame | None = None  # arrivals of strides gone by that the next slide still takes in

    def tables(self) -> dict[str, DataFrame]:
        return {n: t for n in self.KEPT if (t := getattr(self, n)) is not None}

    def restore(self, tables: dict[str, DataFrame], slide_id: int) -> None:
        for n, t in tables.items():
            setattr(self, n, t)
        self.slide_id = slide_id

    @property
    def keeps_triples(self) -> bool:
        return self.method != "full" or bool(self.opts & {"region", "lifetime"})

    def step(self, slide_id: int, count: bool = False) -> DataFrame:
        keys, at, first = ["src", "dst"], slide_id * self.beta, self.edges is None or slide_id != (self.slide_id or 0) + 1
        old_cuts = [t for t in self.tables().values() if hasattr(t, "cut_path")]
        after = at - self.tau
        hurt = delta = None
        if first:
            self.edges = cut(windowing.snapshot(self.arrivals, at, self.tau), "edges")
            edges = self.edges.select(*keys)
            entered, expired, refreshed = edges, edges.limit(0), self.edges
            if self.keeps_triples:
                self.triples = cut(list_triples(self.edges, carry="t_last"), "triples")
                self.sup = cut(supports(edges, triples=self.triples), "sup")
                self.work[slide_id] = {"triples": self.triples.count(), "touched": self.edges.count()}
        else:
            strip = self.arrivals.where((F.col("t") > F.greatest(F.lit(at - self.beta), F.lit(after))) & (F.col("t") <= at))
            old = self.edges
            if self.late is not None:
                late = self.late.where(F.col("t") > after).select(*keys, "t")
                strip = strip.select(*keys, "t").unionByName(late).unionByName(old.join(late, keys, "left_semi").select(*keys, F.col("t_last").alias("t")))
                self.late = None
            refreshed = cut(strip.groupBy(*keys).agg(F.max("t").alias("t_last")), "strip")
            few = _few(refreshed.select(*keys))
            entered = cut(refreshed.join(old, keys, "left_anti").select(*keys), "entered")
            expired = cut(old.where(F.col("t_last") <= after).join(few, keys, "left_anti").select(*keys), "expired")
            self.edges = cut(old.where(F.col("t_last") > after).join(few, keys, "left_anti").unionByName(refreshed), "edges")
            edges = self.edges.select(*keys)
            if self.keeps_triples:
                delta, hurt = self._advance(slide_id, refreshed, expired, entered, after)
        live = alive(self.triples, after) if self.keeps_triples else None
        if self.method == "layered":
            new = layers.build(edges, self.kc, self.kf, endgame=self.endgame) if first else layers.slide(self.layers, expired, entered, self.kc, self.kf, self.endgame, live, hurt)
            self.layers = cut(new, "layers")
            self.community = layers.community(self.layers)
        elif self.method == "index":
            new = trussness.build(edges, endgame=self.endgame) if first else trussness.update(self.index, edges, entered, self.endgame, live, hurt)
            self.index = cut(new, "index")
            self.community = trussness.query(self.index, self.kc, self.kf)
        else:
            found = self._peeled(slide_id, edges, entered, expired, refreshed, None if first else delta, live, first, count)
            self.community = cut(found, "community")
        self.slide_id = slide_id
        kept = {t.cut_path for t in self.tables().values() if hasattr(t, "cut_path")}
        forget(*[t for t in old_cuts if t.cut_path not in kept])
        return self.community

    def _advance(self, slide_id: int, refreshed: DataFrame, expired: DataFrame, entered: DataFrame, after: int) -> tuple[DataFrame, DataFrame]:
        """Move triangles and supports on; the triangles with a new arrival, and the edges that lost a triangle."""
        keys, gone = ["src", "dst"], expired.count()
        delta = cut(delta_triples(self.edges, refreshed, "t_last"), "delta")
        hurt = cut(edges_of(alive(around(self.triples, expired, rows=gone), after)).unionByName(edges_of(around(self.triples, expired, rows=gone)).join(self.edges, keys, "left_semi")).distinct(), "hurt")
        n = delta.count()
        old = self.triples.join(_few(delta.select("x", "y", "z")), ["x", "y", "z"], "left_anti")
        self.triples = cut(alive(old, after).unionByName(alive(delta, after)), "triples")
        touched = cut(edges_of(delta).unionByName(hurt).unionByName(entered).distinct().join(self.edges, keys, "left_semi"), "touched")
        n_touched = touched.count()
        again = supports(touched, triples=around(self.triples, touched, rows=n_touched))
        self.sup = cut(self.sup.join(_few(touched.unionByName(expired)), keys, "left_anti").unionByName(again), "sup")
        self.work[slide_id] = {"triples": n, "touched": n_touched}
        return delta, hurt

    def _good(self) -> DataFrame:
        return self.sup.where((F.col("csup") >= self.kc) & (F.col("fsup") >= self.kf)).select("src", "dst")

    def _peeled(self, slide_id: int, edges: DataFrame, entered: DataFrame, expired: DataFrame, refreshed: DataFrame, delta: DataFrame | None, live: DataFrame | None, first: bool, count: bool) -> DataFrame:
        k = {"kc": self.kc, "kf": self.kf}
        todo = edges
        if "lifetime" in self.opts:
            at = slide_id * self.beta
            slots = lifetime.predict(self.edges, at, self.tau, self.beta, "long", triples=live) if first else lifetime.update(self.slots, self.edges, refreshed, at, self.tau, self.beta, live, delta)
            self.slots = cut(slots, "slots")
            todo = cut(lifetime.candidates(self.slots, slide_id, **k), "candidates")
        left = None
        if "region" in self.opts and not first:
            left = region.after_delete(self.community, expired, self.kc, self.kf, self.endgame)
            reached = region.closure(edges, entered, self.kc, self.kf, endgame=self.endgame, triples=live, good=todo if "lifetime" in self.opts else self._good())
            todo = reached
        if "bounds" in self.opts:
            todo = bounds.prune(todo, self.kc, self.kf, endgame=self.endgame)
        if count:
            self.work.setdefault(slide_id, {})["peel_input"] = todo.count()
        found = truss(todo, self.kc, self.kf, endgame=self.endgame)
        return found if left is None else left.unionByName(found).distinct()


def _few(rows: DataFrame) -> DataFrame:
    """Rows of ids to broadcast, if they are few; a cut is counted from its footers."""
    return F.broadcast(rows) if rows.count() <= FEW else rows


def monitor(arrivals: DataFrame, tau: int, beta: int, kc: int, kf: int, lo: int, hi: int, q: list[int] | None = None, method: str = "full", opts: tuple = (), endgame: int | None = None) -> DataFrame:
    """(slide_id, src, dst): the community at every slide from lo to hi. Runs jobs when called.

    Segments of slides whose arrivals fit in a task go from slide to slide there, all segments side by side: as adjacency
    sets (live.py), or, where they are too many for these, as sorted arrays (bulk.py). Beyond that, or with endgame=0, the
    state is kept in tables from slide to slide.
    """
    found = monitor_many(arrivals, tau, beta, [(0, kc, kf)], lo, hi, method, opts, endgame).drop("qid")
    return found if not q else covering(found, q)


def covering(found: DataFrame, q: list[int]) -> DataFrame:
    """The slides whose community has all query vertices."""
    ends = found.select("slide_id", F.explode(F.array("src", "dst")).alias("v")).where(F.col("v").isin(list(set(q))))
    good = ends.groupBy("slide_id").agg(F.count_distinct("v").alias("n")).where(F.col("n") == len(set(q))).select("slide_id")
    return found.join(good, "slide_id", "left_semi")


def monitor_many(arrivals: DataFrame, tau: int, beta: int, queries: list[tuple[int, int, int]], lo: int, hi: int, method: str = "full", opts: tuple = (), endgame: int | None = None) -> DataFrame:
    """(slide_id, qid, src, dst) of concurrent queries (qid, kc, kf): one graph and one state a query, one index for all of them."""
    for _, kc, kf in queries:
        _checked(method, opts, kc, kf)
    windowing.check_window(tau, beta)
    rows = live.segmented(arrivals, tau, beta, lo, hi)
    if endgame is None and live.fits(rows):
        return live.over_slides(rows, tau, beta, queries, lo, hi, method, tuple(opts)).select("slide_id", "qid", "src", "dst")
    arrivals = arrivals if hasattr(arrivals, "cut_path") else cut(arrivals.select("src", "dst", "t"), "arrivals")
    if endgame is None and (cut_up := bulk.segmented(arrivals, tau, beta, lo, hi)):
        return bulk.over_slides(cut_up[0], tau, beta, queries, lo, hi, method, tuple(opts), cut_up[1])
    found = None
    # an index answers every threshold: one state serves all queries
    for served in [queries] if method == "index" and queries else [[q] for q in queries]:
        m = Monitor(arrivals, tau, beta, *served[0][1:], method, opts, endgame)
        for i in range(lo, hi + 1):
            community = m.step(i)
            for qid, kc, kf in served:
                own = trussness.query(m.index, kc, kf) if method == "index" else community
                one = cut(own, "slide").select(F.lit(i).cast("long").alias("slide_id"), F.lit(qid).cast("long").alias("qid"), "src", "dst")
                found = one if found is None else found.unionByName(one)
    return found


def all_slides(arrivals: DataFrame, tau: int, beta: int, kc: int, kf: int, lo: int, hi: int, endgame: int | None = None) -> DataFrame:
    """(slide_id, src, dst) by full peels of all slides in one plan, keyed by slide: the backfill of a finished stream."""
    check_thresholds(kc, kf)
    keyed = windowing.assign(arrivals, tau, beta, lo, hi).withColumns({"kc": F.lit(kc), "kf": F.lit(kf)})
    return truss(keyed, by=("slide_id",), endgame=endgame)


def members(found: DataFrame) -> DataFrame:
    """(slide_id, v): vertices of every slide's community."""
    return found.select("slide_id", F.explode(F.array("src", "dst")).alias("v")).distinct()


def evolution(found: DataFrame) -> DataFrame:
    """(slide_id, vertex, change) between consecutive slides: join, leave or stay; at the first slide all join."""
    m = members(found)
    span = m.agg(F.min("slide_id").alias("a"), F.max("slide_id").alias("b"))
    then = m.select((F.col("slide_id") + 1).alias("slide_id"), F.col("v"), F.lit(True).alias("before"))
    both = m.withColumn("now", F.lit(True)).join(then, ["slide_id", "v"], "full").crossJoin(F.broadcast(span)).where("slide_id <= b")
    change = F.when(F.col("before").isNull(), "join").when(F.col("now").isNull(), "leave").otherwise("stay")
    return both.select("slide_id", F.col("v").alias("vertex"), change.alias("change"))


def roles(found: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, v, out_deg, in_deg, role) inside a truss: hubs point out, authorities are pointed at."""
    ends = found.select(*by, F.explode(F.array(F.struct(F.col("src").alias("v"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("v"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("e"))
    d = ends.groupBy(*by, F.col("e.v").alias("v")).agg(F.sum("e.o").alias("out_deg"), F.sum("e.i").alias("in_deg"))
    role = F.when(F.col("out_deg") > F.col("in_deg"), "hub").when(F.col("out_deg") < F.col("in_deg"), "authority").otherwise("balanced")
    return d.withColumn("role", role)


