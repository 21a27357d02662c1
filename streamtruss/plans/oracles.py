"""Independent SQL for the same results, run by DuckDB on the same tables: nested loops and recursive peels, no shared code."""

from __future__ import annotations

N_EVENTS = "(SELECT max(event_id) FROM events)"
N_LINES = "(SELECT count(*) FROM lineitem)"
LINE_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey"

RELAY = "SELECT a.user_id AS src, b.user_id AS dst, b.event_id AS ord FROM events a JOIN events b ON b.event_id = a.event_id + 1 WHERE a.user_id != b.user_id"
TRADE = f"SELECT src, dst, ord FROM (SELECT s_nationkey::BIGINT AS src, c_nationkey::BIGINT AS dst, row_number() OVER (ORDER BY {LINE_ORDER}) AS ord FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey) WHERE src != dst"
HANDOFF = f"SELECT src, dst, ord FROM (SELECT l_suppkey AS src, dst, row_number() OVER (ORDER BY {LINE_ORDER}) AS ord FROM (SELECT *, lead(l_suppkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate) AS dst FROM lineitem) WHERE dst IS NOT NULL) WHERE src != dst"
COPURCHASE = "SELECT DISTINCT l_partkey AS src, dst FROM (SELECT l_partkey, unnest([lead(l_partkey, 1) OVER w, lead(l_partkey, 2) OVER w]) AS dst FROM lineitem WINDOW w AS (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate)) WHERE dst IS NOT NULL AND dst != l_partkey"
KNN = "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id != b.vec_id) WHERE r <= 8"
SHOPPERS = "SELECT DISTINCT src, dst FROM (SELECT lag(o_custkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, l_orderkey, o_custkey) AS src, o_custkey AS dst FROM lineitem JOIN orders ON o_orderkey = l_orderkey) WHERE src != dst"
BUYS = "SELECT DISTINCT o_custkey AS src, l_suppkey + 1000000000000 AS dst FROM lineitem JOIN orders ON o_orderkey = l_orderkey"
PAGELINKS = "SELECT DISTINCT page_id AS src, 1000000000000 + dense_rank() OVER (ORDER BY href) AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)"


def window(stream: str, at: str, tau: str) -> str:
    """Edges (src, dst, t_last) of (at - tau, at]."""
    return f"SELECT src, dst, max(ord) AS t_last FROM ({stream}) WHERE ord > {at} - {tau} AND ord <= {at} GROUP BY src, dst"


def keyed(edges: str, kc: int | str = 0, kf: int | str = 0) -> str:
    return f"SELECT 0 AS g, src, dst, {kc} AS kc, {kf} AS kf FROM ({edges})"


def slides(stream: str, tau: str, beta: str, lo: str, hi: str, kc: int = 0, kf: int = 0) -> str:
    return f"SELECT i AS g, src, dst, max(ord) AS t_last, {kc} AS kc, {kf} AS kf FROM ({stream}) JOIN (SELECT unnest(range({lo}, {hi} + 1)) AS i) ON ord > i * {beta} - {tau} AND ord <= i * {beta} GROUP BY i, src, dst"


def _flow_rows(e: str, extra: str = "", pair: str = "1") -> str:
    """One row for each flow pattern; pair gives a value of its two edges p and q."""
    return f"""SELECT e.g, e.src, e.dst, p.dst AS w, {pair} AS v{extra} FROM {e} e JOIN {e} p ON p.g = e.g AND p.src = e.src JOIN {e} q ON q.g = e.g AND q.src = p.dst AND q.dst = e.dst
 UNION ALL SELECT e.g, e.src, e.dst, p.dst AS w, {pair} AS v{extra} FROM {e} e JOIN {e} p ON p.g = e.g AND p.src = e.src JOIN {e} q ON q.g = e.g AND q.src = e.dst AND q.dst = p.dst
 UNION ALL SELECT e.g, e.src, e.dst, p.src AS w, {pair} AS v{extra} FROM {e} e JOIN {e} p ON p.g = e.g AND p.dst = e.src JOIN {e} q ON q.g = e.g AND q.src = p.src AND q.dst = e.dst"""


def _cycle_rows(e: str, pair: str = "1") -> str:
    return f"SELECT e.g, e.src, e.dst, p.dst AS w, {pair} AS v FROM {e} e JOIN {e} p ON p.g = e.g AND p.src = e.dst JOIN {e} q ON q.g = e.g AND q.src = p.dst AND q.dst = e.src"


def supports(e: str) -> str:
    """(g, src, dst, kc, kf, csup, fsup) of the relation e."""
    return f"""SELECT e.g, e.src, e.dst, e.kc, e.kf, coalesce(c.n, 0) AS csup, coalesce(f.n, 0) AS fsup FROM {e} e
 LEFT JOIN (SELECT g, src, dst, count(*) AS n FROM ({_cycle_rows(e)}) GROUP BY ALL) c ON c.g = e.g AND c.src = e.src AND c.dst = e.dst
 LEFT JOIN (SELECT g, src, dst, count(DISTINCT w) AS n FROM ({_flow_rows(e)}) GROUP BY ALL) f ON f.g = e.g AND f.src = e.src AND f.dst = e.dst"""


def with_supports(edges: str, select: str) -> str:
    """edges gives (g, src, dst, kc, kf); select reads sup."""
    return f"WITH e0 AS ({edges}), sup AS ({supports('e0')}) {select}"


def with_peel(edges: str, select: str) -> str:
    """select reads layers (g, src, dst, layer): the round that drops an edge, null for survivors.

    A round keeps the edges that pass; the recursion stops when none fails or none is left, so that the last set
    of each g is tested once more.
    """
    return f"""WITH RECURSIVE e0 AS ({edges}), peel AS (
 SELECT 0 AS k, g, src, dst, kc, kf FROM e0
 UNION ALL (
  WITH cur AS (SELECT * FROM peel), s AS ({supports('cur')}), bad AS (SELECT DISTINCT g FROM s WHERE csup < kc OR fsup < kf)
  SELECT (SELECT max(k) FROM cur) + 1, s.g, s.src, s.dst, s.kc, s.kf FROM s WHERE s.g IN (SELECT g FROM bad) AND s.csup >= s.kc AND s.fsup >= s.kf)
), last AS (SELECT g, max(k) AS k FROM peel GROUP BY g), final AS (SELECT p.* FROM peel p JOIN last l ON l.g = p.g AND l.k = p.k),
 tested AS (SELECT g, bool_and(csup >= kc AND fsup >= kf) AS ok FROM ({supports('final')}) GROUP BY g),
 layers AS (SELECT p.g, p.src, p.dst, CASE WHEN any_value(t.ok) AND max(p.k) = any_value(l.k) THEN NULL ELSE (max(p.k) + 1)::BIGINT END AS layer
  FROM peel p JOIN last l ON l.g = p.g JOIN tested t ON t.g = p.g GROUP BY p.g, p.src, p.dst)
{select}"""


def truss(edges: str) -> str:
    return with_peel(edges, "SELECT src, dst FROM layers WHERE layer IS NULL")


def limits(edges: str, select: str) -> str:
    """edges gives (g, src, dst); select reads limits (g, kc_max, kf_max), the largest thresholds of pure trusses of every g that has edges.

    Each g is peeled for cycles (2 * g) and for flows (2 * g + 1): a round drops the edges that fail, and one in which none fails
    raises the threshold. The last threshold that was tried is one above the largest.
    """
    return f"""WITH RECURSIVE e0 AS (SELECT 2 * g + i AS g, src, dst, 0 AS kc, 0 AS kf FROM ({edges}), (SELECT unnest([0, 1]) AS i)), peel AS (
 SELECT g, src, dst, kc, kf FROM e0
 UNION ALL (
  WITH cur AS (SELECT * FROM peel), s AS ({supports('cur')}), bad AS (SELECT DISTINCT g FROM s WHERE csup < kc OR fsup < kf)
  SELECT s.g, s.src, s.dst, s.kc + (bad.g IS NULL AND s.g % 2 = 0)::INT, s.kf + (bad.g IS NULL AND s.g % 2 = 1)::INT FROM s LEFT JOIN bad ON bad.g = s.g WHERE s.csup >= s.kc AND s.fsup >= s.kf)
), limits AS (SELECT g // 2 AS g, (max(kc) - 1)::BIGINT AS kc_max, (max(kf) - 1)::BIGINT AS kf_max FROM peel GROUP BY g // 2)
{select}"""


def h_bound(edges: str, kind: str, multi: str = "max") -> str:
    """(src, dst, h) over the supports of the pattern's edges."""
    sup = "csup" if kind == "cycle" else "fsup"
    rows = _cycle_rows("sup", f"least(p.{sup}, q.{sup})") if kind == "cycle" else f"SELECT g, src, dst, w, {multi}(v) AS v FROM ({_flow_rows('sup', pair=f'least(p.{sup}, q.{sup})')}) GROUP BY ALL"
    ranked = f"SELECT src, dst, count(*) AS h FROM (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY v DESC) AS r FROM ({rows})) WHERE v >= r GROUP BY src, dst"
    return with_supports(edges, f"SELECT s.src, s.dst, coalesce(h, 0)::BIGINT AS h FROM sup s LEFT JOIN ({ranked}) USING (src, dst)")


def grid(edges: str, kcs: range, kfs: range) -> str:
    """Keyed edges for every pair of thresholds; g = 100 * kc + kf."""
    return f"SELECT 100 * kc + kf AS g, src, dst, kc, kf FROM ({edges}), (SELECT unnest(range({kcs.start}, {kcs.stop})) AS kc), (SELECT unnest(range({kfs.start}, {kfs.stop})) AS kf)"


def closure(edges: str, seeds: str, kc: int, kf: int, layers: bool = False) -> str:
    """Edges that seeds reach over shared triangles through edges that meet both thresholds."""
    near = "SELECT DISTINCT a.src AS s, a.dst AS d, b.src AS s2, b.dst AS d2 FROM e0 a JOIN e0 b ON (a.src IN (b.src, b.dst))::INT + (a.dst IN (b.src, b.dst))::INT >= 1 JOIN pairs p ON p.lo = least(CASE WHEN a.src IN (b.src, b.dst) THEN a.dst ELSE a.src END, CASE WHEN b.src IN (a.src, a.dst) THEN b.dst ELSE b.src END) AND p.hi = greatest(CASE WHEN a.src IN (b.src, b.dst) THEN a.dst ELSE a.src END, CASE WHEN b.src IN (a.src, a.dst) THEN b.dst ELSE b.src END)"
    same = "SELECT a.src, a.dst, a.dst, a.src FROM e0 a JOIN e0 b ON a.src = b.dst AND a.dst = b.src WHERE EXISTS (SELECT 1 FROM pairs p JOIN pairs q ON (p.lo = a.src OR p.hi = a.src) AND (q.lo = a.dst OR q.hi = a.dst) AND (p.lo + p.hi - a.src) = (q.lo + q.hi - a.dst))"
    first = "SELECT src AS s, dst AS d FROM seeds" + (" UNION SELECT s2, d2 FROM near JOIN seeds ON s = src AND d = dst" if layers else "")
    return f"""WITH RECURSIVE e0 AS ({edges}), sup AS ({supports('e0')}), good AS (SELECT src, dst FROM sup WHERE csup >= {kc} AND fsup >= {kf}), pairs AS (SELECT DISTINCT least(src, dst) AS lo, greatest(src, dst) AS hi FROM e0),
 near AS ({near} UNION {same}), seeds AS ({seeds}),
 reach AS (SELECT s, d FROM ({first}) JOIN good ON src = s AND dst = d UNION SELECT n.s2, n.d2 FROM reach r JOIN near n ON n.s = r.s AND n.d = r.d JOIN good ON src = n.s2 AND dst = n.d2)
SELECT s AS src, d AS dst FROM reach"""


def h_twice(edges: str) -> str:
    """(src, dst, h): the cycle h-index over the cycle h-indexes."""
    once = h_bound(edges, "cycle")
    rows = _cycle_rows("one", "least(p.h, q.h)")
    ranked = f"SELECT src, dst, count(*) AS h FROM (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY v DESC) AS r FROM ({rows})) WHERE v >= r GROUP BY src, dst"
    return f"WITH one AS (SELECT 0 AS g, * FROM ({once})) SELECT s.src, s.dst, coalesce(k.h, 0)::BIGINT AS h FROM one s LEFT JOIN ({ranked}) k USING (src, dst)"
