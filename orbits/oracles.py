"""DuckDB SQL that answers the same queries by plain recursive walks over the given tables."""

from __future__ import annotations

from orbits.sources.workloads import WORKLOADS

#: Common tables on fn: r0, which elements each one reaches, and lim, after how many steps any walk has met all it meets.
REACH = """r0(i, x) AS (SELECT i, f FROM fn UNION SELECT r0.i, fn.f FROM r0 JOIN fn ON fn.i = r0.x),
lim AS (SELECT max(n) + 1 AS h FROM (SELECT count(*) AS n FROM r0 GROUP BY i) z),
"""


def _head(name: str, batch: str, **knobs) -> str:
    w = WORKLOADS[name]
    text = batch.format(sigma=w.sigma, **knobs)
    return f"WITH RECURSIVE fn AS ({w.duck()}),\nq AS ({text}),\n"


def positive_walk() -> str:
    return """w(qid, x, k, k1, k2) AS (
  SELECT qid, i, CAST(0 AS BIGINT), k1, k2 FROM q
  UNION ALL SELECT qid, f, k + 1, k1, k2 FROM w JOIN fn ON fn.i = x WHERE k < k2
), p AS (SELECT DISTINCT qid, x FROM w WHERE k >= k1),
pl AS (SELECT qid, x AS elem, label FROM p JOIN fn ON fn.i = x)
"""


def negative_walk(point: bool) -> str:
    k1, k2 = ("k", "k") if point else ("k1", "k2")
    return f"""w(qid, x, n, a, b) AS (
  SELECT qid, i, CAST(0 AS BIGINT), {k1}, {k2} FROM q
  UNION ALL SELECT qid, fn.i, n + 1, a, b FROM w JOIN fn ON fn.f = x WHERE n < b
), p AS (SELECT DISTINCT qid, x FROM w WHERE n >= a AND n > 0),
pl AS (SELECT qid, x AS elem, label FROM p JOIN fn ON fn.i = x)
"""


SUMMARY = {
    "min": "SELECT q.qid, m.elem, m.label FROM q LEFT JOIN (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY label, elem) AS nth FROM pl) z WHERE nth = 1) m ON m.qid = q.qid",
    "max": "SELECT q.qid, m.elem, m.label FROM q LEFT JOIN (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY label DESC, elem) AS nth FROM pl) z WHERE nth = 1) m ON m.qid = q.qid",
    "select": "SELECT q.qid, m.elem, m.label FROM q LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY label, elem) AS nth FROM pl) m ON m.qid = q.qid AND m.nth = q.r",
    "median": "SELECT q.qid, m.elem, m.label FROM q LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY label, elem) AS nth, count(*) OVER (PARTITION BY qid) AS n FROM pl) m ON m.qid = q.qid AND m.nth = (n + 1) // 2",
    "top_r": "SELECT m.qid, CAST(nth AS INT) AS rank, m.elem, m.label FROM q JOIN (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY label DESC, elem) AS nth FROM pl) m ON m.qid = q.qid AND m.nth <= q.r",
    "majority": "SELECT c.qid, label, freq, size FROM q JOIN (SELECT qid, label, count(*) AS freq, CAST(sum(count(*)) OVER (PARTITION BY qid) AS BIGINT) AS size FROM pl GROUP BY qid, label) c ON c.qid = q.qid WHERE freq * den > num * size",
    "count": "SELECT q.qid, count(elem) AS cnt FROM q LEFT JOIN pl ON pl.qid = q.qid AND label BETWEEN l1 AND l2 GROUP BY q.qid",
    "report": "SELECT pl.qid, elem, label FROM q JOIN pl ON pl.qid = q.qid AND label BETWEEN l1 AND l2",
    "elements": "SELECT qid, elem, label FROM pl",
    "size": "SELECT q.qid, count(elem) AS cnt FROM q LEFT JOIN pl ON pl.qid = q.qid GROUP BY q.qid",
}


def path(name: str, kind: str, summary: str, batch: str, identity: bool = False, **knobs) -> str:
    """kind: positive, point or negative."""
    walk = positive_walk() if kind == "positive" else negative_walk(kind == "point")
    head = _head(name, batch, **knobs)
    if identity:
        head = head.replace("WITH RECURSIVE fn AS (", "WITH RECURSIVE fn0 AS (", 1).replace("),\nq AS (", "),\nfn AS (SELECT i, f, i AS label FROM fn0),\nq AS (", 1)
    return head + walk + SUMMARY[summary]


def power(name: str, batch: str) -> str:
    return _head(name, batch) + positive_walk().split("),\npl AS")[0] + ")\nSELECT qid, x AS elem FROM w WHERE k = k2"


def ring_far(name: str, batch: str) -> str:
    """Far steps on a permutation, by positions on its cycles found through an explicit order of each ring."""
    return f"""WITH fn AS ({WORKLOADS[name].duck()}), q AS ({batch}),
r AS (SELECT event_id + 1 AS i, user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS pos, count(*) OVER (PARTITION BY user_id) AS c FROM events),
s AS (SELECT qid, user_id, unnest(range(0, least(k2 - k1 + 1, c))) AS d, pos, k1, c FROM q JOIN r ON r.i = q.i),
pl AS (SELECT qid, r.i AS elem, label FROM s JOIN r ON r.user_id = s.user_id AND r.pos = (s.pos + k1 + d) % s.c JOIN fn ON fn.i = r.i)
{SUMMARY["min"]}"""


def meeting(name: str, batch: str) -> str:
    return _head(name, batch) + REACH + """w1(qid, x, k, h) AS (SELECT qid, i, CAST(0 AS BIGINT), h FROM q, lim UNION ALL SELECT qid, f, k + 1, h FROM w1 JOIN fn ON fn.i = x WHERE k < h),
w2(qid, x, k, h) AS (SELECT qid, i2, CAST(0 AS BIGINT), h FROM q, lim UNION ALL SELECT qid, f, k + 1, h FROM w2 JOIN fn ON fn.i = x WHERE k < h),
a AS (SELECT qid, x, min(k) AS k FROM w1 GROUP BY qid, x), b AS (SELECT qid, x, min(k) AS k FROM w2 GROUP BY qid, x),
m AS (SELECT a.qid, a.x AS elem, a.k, b.k AS k2 FROM a JOIN b ON a.qid = b.qid AND a.x = b.x)
"""


_BEST = "SELECT * FROM m b WHERE NOT EXISTS (SELECT 1 FROM m o WHERE o.qid = b.qid AND o.k <= b.k AND o.k2 <= b.k2 AND (o.k < b.k OR o.k2 < b.k2))"


def nav_meeting(name: str, batch: str) -> str:
    return meeting(name, batch) + f"SELECT qid, elem, k, k2 FROM ({_BEST}) z"


def nav_same_time(name: str, batch: str) -> str:
    return meeting(name, batch) + """, t AS (SELECT w1.qid, min(w1.k) AS k FROM w1 JOIN w2 ON w2.qid = w1.qid AND w2.k = w1.k AND w2.x = w1.x GROUP BY w1.qid)
SELECT q.qid, t.k FROM q LEFT JOIN t ON t.qid = q.qid"""


def nav_meeting_labelled(name: str, batch: str) -> str:
    best = _BEST.replace("FROM m", "FROM l")
    return meeting(name, batch) + f", l AS (SELECT m.* FROM m JOIN fn ON fn.i = m.elem JOIN q ON q.qid = m.qid WHERE label BETWEEN l1 AND l2)\nSELECT qid, elem, k, k2 FROM ({best}) z"


def _until(name: str, batch: str, step: str) -> str:
    """h (qid, x, k): hits on walks that go on from every element but a hit. step: the join to the next element."""
    return _head(name, batch) + REACH + f"""w(qid, x, k, hit, a, b, h) AS (
  SELECT qid, q.i, CAST(0 AS BIGINT), label BETWEEN l1 AND l2, l1, l2, h FROM q JOIN fn ON fn.i = q.i, lim
  UNION ALL SELECT w.qid, n.i, k + 1, n.label BETWEEN a AND b, a, b, h FROM w {step} WHERE NOT hit AND k < h
), h AS (SELECT qid, x, k, row_number() OVER (PARTITION BY qid ORDER BY k, x) AS nth FROM w WHERE hit)
SELECT q.qid, h.x AS elem, h.k FROM q LEFT JOIN h ON h.qid = q.qid AND nth = 1"""


def nav_next(name: str, batch: str) -> str:
    return _until(name, batch, "JOIN fn p ON p.i = w.x JOIN fn n ON n.i = p.f")


def nav_prev(name: str, batch: str) -> str:
    return _until(name, batch, "JOIN fn n ON n.f = w.x")


def nav_nth(name: str, batch: str, single: bool) -> str:
    last = "l1" if single else "l2"
    return _head(name, batch) + REACH + f"""w(qid, x, k, hits, a, b, t, h) AS (
  SELECT qid, q.i, CAST(0 AS BIGINT), CAST(label BETWEEN l1 AND {last} AS BIGINT), l1, {last}, m, h FROM q JOIN fn ON fn.i = q.i, lim
  UNION ALL SELECT w.qid, n.i, k + 1, hits + CAST(n.label BETWEEN a AND b AS BIGINT), a, b, t, h FROM w JOIN fn p ON p.i = w.x JOIN fn n ON n.i = p.f WHERE hits < t AND k < t * h
) SELECT q.qid, w.x AS elem, w.k FROM q LEFT JOIN w ON w.qid = q.qid AND hits = m"""


def coords(name: str) -> str:
    """Common tables: cyc (i, comp, c, pos), rows (i, f, label, comp, c, on_cycle, pos, tail, entry, depth)."""
    return f"""WITH RECURSIVE fn AS ({WORKLOADS[name].duck()}),
r0(i, x) AS (SELECT i, f FROM fn UNION SELECT r0.i, fn.f FROM r0 JOIN fn ON fn.i = r0.x),
cyc0 AS (SELECT i, count(*) AS c FROM r0 WHERE i IN (SELECT i FROM r0 WHERE x = i) GROUP BY i),
cw(i, x, k) AS (SELECT i, i, 0 FROM cyc0 UNION ALL SELECT cw.i, fn.f, k + 1 FROM cw JOIN fn ON fn.i = cw.x JOIN cyc0 ON cyc0.i = cw.i WHERE k + 1 < c),
cyc AS (SELECT m.i, m.comp, c, (c - k) % c AS pos FROM (SELECT i, min(x) AS comp, arg_min(k, x) AS k FROM cw GROUP BY i) m JOIN cyc0 ON cyc0.i = m.i),
tw(i, x, k) AS (SELECT i, i, 0 FROM fn UNION ALL SELECT tw.i, fn.f, k + 1 FROM tw JOIN fn ON fn.i = tw.x WHERE tw.x NOT IN (SELECT i FROM cyc)),
rows AS (SELECT fn.i, fn.f, fn.label, comp, CAST(c AS BIGINT) AS c, k = 0 AS on_cycle, CAST(CASE WHEN k = 0 THEN pos END AS BIGINT) AS pos, CAST(k AS BIGINT) AS tail, x AS entry, CAST(k + c - 1 - pos AS BIGINT) AS depth
  FROM tw JOIN cyc ON cyc.i = tw.x JOIN fn ON fn.i = tw.i),
below AS (SELECT t.x AS i, count(*) AS size FROM tw t WHERE t.x NOT IN (SELECT i FROM cyc) GROUP BY t.x
  UNION ALL SELECT a.i, count(*) FROM cyc a JOIN rows b ON b.comp = a.comp JOIN cyc e ON e.i = b.entry WHERE e.pos <= a.pos GROUP BY a.i)
"""


def preorder(name: str) -> str:
    """coords() with pre (i, comp, c, depth, label, pre, lvl): ranks of the lists of children on the way from the root,
    the cycle child first, and of the level array."""
    return coords(name) + """, pth(i, path) AS (
  SELECT i, CAST([] AS BIGINT[]) FROM rows WHERE depth = 0
  UNION ALL SELECT r.i, list_append(path, CASE WHEN r.on_cycle THEN 0 ELSE r.i END) FROM pth JOIN rows r ON r.f = pth.i AND r.depth > 0
), pr AS (SELECT rows.i, rows.f, comp, c, depth, label, path, row_number() OVER (ORDER BY comp, path) AS pre FROM pth JOIN rows ON rows.i = pth.i),
pre AS (SELECT *, row_number() OVER (ORDER BY comp, depth % c, depth, pre) AS lvl FROM pr)
"""
