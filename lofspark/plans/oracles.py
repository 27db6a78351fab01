"""DuckDB SQL for the queries: brute force over all pairs, from the definitions."""

from __future__ import annotations

from collections.abc import Sequence

from lofspark.sources.workloads import Workload


def _d2(d: int, a: str = "a", b: str = "b") -> str:
    return " + ".join(f"({a}.x{j} - {b}.x{j}) * ({a}.x{j} - {b}.x{j})" for j in range(d))


def chain(w: Workload, k: int = 6, points: str | None = None, name: str = "", key: str | None = None) -> str:
    """Common table expressions p, n (neighbours), kd, r (reach), l (density), f (score); ``name`` is a suffix."""
    s = name
    group = f", a.{key}" if key else ""
    same = f" AND a.{key} = b.{key}" if key else ""
    inf = "'infinity'::DOUBLE"
    return f"""p{s} AS MATERIALIZED ({points or w.sql}),
nn{s} AS (SELECT a.id{group}, unnest(min({{'d2': {_d2(w.dims)}, 'nid': b.id}}, {k})) AS e FROM p{s} a JOIN p{s} b ON a.id <> b.id{same} GROUP BY a.id{group}),
n{s} AS MATERIALIZED (SELECT id{', ' + key if key else ''}, e.nid AS nid, sqrt(e.d2) AS d FROM nn{s}),
kd{s} AS (SELECT id, max(d) AS kdist, min(d) AS nn1 FROM n{s} GROUP BY id),
r{s} AS (SELECT n.id, n.nid, n.d, greatest(n.d, kd.kdist) AS reach, kd.nn1 FROM n{s} n JOIN kd{s} kd ON n.nid = kd.id),
l{s} AS MATERIALIZED (SELECT id, CASE WHEN avg(reach) = 0 THEN {inf} ELSE 1 / avg(reach) END AS lrd,
  CASE WHEN min(nn1) = 0 THEN {inf} ELSE max(reach) / min(nn1) END AS bound FROM r{s} GROUP BY id),
f{s} AS MATERIALIZED (SELECT n.id, avg(CASE WHEN q.lrd = {inf} AND o.lrd = {inf} THEN 1.0::DOUBLE WHEN o.lrd = {inf} THEN 0.0::DOUBLE ELSE q.lrd / o.lrd END) AS lof
  FROM n{s} n JOIN l{s} q ON n.nid = q.id JOIN l{s} o ON n.id = o.id GROUP BY n.id)"""


def ranked(n: int, source: str = "f") -> str:
    return f"SELECT row_number() OVER (ORDER BY round(lof, 6) DESC, id) AS rank, id, round(lof, 6) AS lof FROM {source} QUALIFY rank <= {n}"


def top(w: Workload, n: int = 10, k: int = 6) -> str:
    return f"WITH {chain(w, k)} {ranked(n)}"


def sweep_k(w: Workload, ks: Sequence[int], n: int = 10) -> str:
    parts = [f"SELECT {k} AS k, * FROM ({ranked(n, f'f{k}')})" for k in ks]
    return "WITH " + ", ".join(chain(w, k, name=str(k)) for k in ks) + " " + " UNION ALL ".join(parts)


def sweep_n(w: Workload, ns: Sequence[int], k: int = 6) -> str:
    return f"WITH {chain(w, k)} " + " UNION ALL ".join(f"SELECT {n} AS n, * FROM ({ranked(n)})" for n in ns)


#: A plan of two by two boxes with these cuts of the events, for checks in SQL.
CUTS = {0: (35.0,), 1: (360.0,)}
_PID = f"((x0 >= {CUTS[0][0]})::INT * 2 + (x1 >= {CUTS[1][0]})::INT)"


def _faces(segments: int) -> str:
    """The pieces of all inner faces of the four boxes."""
    c = (CUTS[0][0], CUTS[1][0])
    out = []
    for pid in range(4):
        high = (pid >> 1, pid & 1)
        for axis in (0, 1):
            side, other = 1 - high[axis], 1 - axis
            a = f"{c[other]}::DOUBLE" if high[other] else f"e.a{other}"
            b = f"e.b{other}" if high[other] else f"{c[other]}::DOUBLE"
            lo = f"{a} + (({b} - {a}) * s.i) / {segments}"
            hi = f"CASE WHEN s.i = {segments - 1} THEN {b} ELSE {a} + (({b} - {a}) * (s.i + 1)) / {segments} END"
            edge = [f"{c[axis]}::DOUBLE AS lo{axis}, {c[axis]}::DOUBLE AS hi{axis}", f"{lo} AS lo{other}, {hi} AS hi{other}"]
            cols = edge if axis == 0 else edge[::-1]
            out.append(f"SELECT {pid} AS pid, {axis} AS axis, {side} AS side, s.i::INT AS seg, {', '.join(cols)} FROM e, s")
    return " UNION ALL ".join(out)


def boxed(w: Workload, segments: int, k: int = 6) -> str:
    """CTEs: q (points with pid), u (face pieces with their bound)."""
    far = "sqrt(" + " + ".join(f"greatest(abs(q.x{j} - f.lo{j}), abs(q.x{j} - f.hi{j})) * greatest(abs(q.x{j} - f.lo{j}), abs(q.x{j} - f.hi{j}))" for j in range(2)) + ")"
    return f"""p AS MATERIALIZED ({w.sql}), q AS MATERIALIZED (SELECT *, {_PID} AS pid FROM p),
e AS (SELECT min(x0) AS a0, max(x0) AS b0, min(x1) AS a1, max(x1) AS b1 FROM p), s AS (SELECT unnest(range({segments})) AS i),
fc AS MATERIALIZED ({_faces(segments)}),
u AS MATERIALIZED (SELECT f.*, coalesce(g.u, 'infinity'::DOUBLE) AS u FROM fc f LEFT JOIN (
  SELECT f.pid, f.axis, f.side, f.seg, {far} AS u FROM q JOIN fc f ON q.pid = f.pid
  QUALIFY row_number() OVER (PARTITION BY f.pid, f.axis, f.side, f.seg ORDER BY {far}) = {k}) g USING (pid, axis, side, seg))"""


def face_bound(w: Workload, segments: int) -> str:
    return f"WITH {boxed(w, segments)} SELECT pid, axis, side, seg, round(u, 6) AS u FROM u"


def unsafe() -> str:
    gap = [f"greatest(u.lo{j} - q.x{j}, q.x{j} - u.hi{j}, 0.0::DOUBLE)" for j in range(2)]
    near = "sqrt(" + " + ".join(f"{g} * {g}" for g in gap) + ")"
    return f"SELECT q.id, bit_or((1::BIGINT << (2 * u.axis + u.side))) AS unsafe FROM q JOIN u ON q.pid = u.pid WHERE {near} <= u.u GROUP BY q.id"


def safe_points(w: Workload, segments: int) -> str:
    return f"WITH {boxed(w, segments)} SELECT q.id, q.pid, coalesce(m.unsafe, 0) AS unsafe, m.id IS NULL AS safe FROM q LEFT JOIN ({unsafe()}) m ON q.id = m.id"


def _support(k: int = 6) -> str:
    """CTE c: points to copy (id, home, pid, faces) by the reach of balls of local neighbours."""
    side = " | ".join(f"(CASE WHEN {h} < {t} THEN {1 << (2 * j + 1)} WHEN {h} > {t} THEN {1 << (2 * j)} ELSE 0 END)" for j, (h, t) in enumerate((("(q.pid >> 1)", "(x.pid >> 1)"), ("(q.pid & 1)", "(x.pid & 1)"))))
    inf = "'infinity'::DOUBLE"
    box = ", ".join(f"CASE WHEN {bit} = 1 THEN least({c}, min(q.x{j} - kdist)) ELSE -{inf} END AS lo{j}, CASE WHEN {bit} = 0 THEN greatest({c}, max(q.x{j} + kdist)) ELSE {inf} END AS hi{j}" for j, (bit, c) in enumerate((("(q.pid >> 1)", CUTS[0][0]), ("(q.pid & 1)", CUTS[1][0]))))
    return f"""lk AS (SELECT a.id, max(e.d) AS kdist FROM (SELECT a.id, unnest(min({{'d': sqrt({_d2(2)}), 'nid': b.id}}, {k})) AS e FROM q a JOIN q b ON a.pid = b.pid AND a.id <> b.id GROUP BY a.id) a GROUP BY a.id),
x AS (SELECT q.pid, {box} FROM q JOIN lk USING (id) GROUP BY q.pid),
c AS (SELECT q.id, q.pid AS home, x.pid, {side} AS faces FROM q JOIN x ON q.pid <> x.pid AND q.x0 BETWEEN x.lo0 AND x.hi0 AND q.x1 BETWEEN x.lo1 AND x.hi1)"""


def support_assignment(w: Workload) -> str:
    return f"WITH {boxed(w, 1)}, {_support()} SELECT id, home, pid FROM c"


def duplication(w: Workload, segments: int) -> str:
    return f"""WITH {boxed(w, segments)}, {_support()}, m AS ({unsafe()}), t AS (SELECT count(*) AS core_rows FROM p)
SELECT 'three_step' AS method, core_rows, (SELECT count(*) FROM c) AS replicas, round((SELECT count(*) FROM c) / core_rows, 6) AS per_core FROM t
UNION ALL SELECT 'dual_safe', core_rows, (SELECT count(*) FROM c JOIN m USING (id) WHERE m.unsafe & c.faces <> 0), round((SELECT count(*) FROM c JOIN m USING (id) WHERE m.unsafe & c.faces <> 0) / core_rows, 6) FROM t"""


def grouped(points: str, d: int, name: str, k: int = 6, n: int = 5) -> str:
    """The top n of every group ``g``; ids are unique in a group only."""
    inf = "'infinity'::DOUBLE"
    return f"""WITH p AS MATERIALIZED ({points}),
nn AS (SELECT a.g, a.id, unnest(min({{'d2': {_d2(d)}, 'nid': b.id}}, {k})) AS e FROM p a JOIN p b ON a.id <> b.id AND a.g = b.g GROUP BY a.g, a.id),
n AS MATERIALIZED (SELECT g, id, e.nid AS nid, sqrt(e.d2) AS d FROM nn),
kd AS (SELECT g, id, max(d) AS kdist FROM n GROUP BY g, id),
l AS MATERIALIZED (SELECT n.g, n.id, CASE WHEN avg(greatest(n.d, kd.kdist)) = 0 THEN {inf} ELSE 1 / avg(greatest(n.d, kd.kdist)) END AS lrd FROM n JOIN kd ON n.g = kd.g AND n.nid = kd.id GROUP BY n.g, n.id),
f AS (SELECT n.g, n.id, avg(CASE WHEN x.lrd = {inf} AND o.lrd = {inf} THEN 1.0::DOUBLE WHEN o.lrd = {inf} THEN 0.0::DOUBLE ELSE x.lrd / o.lrd END) AS lof
  FROM n JOIN l x ON n.g = x.g AND n.nid = x.id JOIN l o ON n.g = o.g AND n.id = o.id GROUP BY n.g, n.id)
SELECT g AS {name}, (row_number() OVER (PARTITION BY g ORDER BY round(lof, 6) DESC, id))::INT AS rank, id, round(lof, 6) AS lof FROM f QUALIFY rank <= {n}"""


def independent(w: Workload, tau: float = 0.8) -> str:
    """(workload, dim, independent): dimensions by falling spread, each kept unless a kept one correlates with it."""
    d = w.dims
    rho = ", ".join(f"abs(corr(x{min(i, j)}, x{max(i, j)}))" if i != j else "1.0" for i in range(d) for j in range(d))
    spread = ", ".join(f"{{'s': stddev_pop(x{j}), 'j': {j}}}" for j in range(d))
    return f"""SELECT '{w.name}' AS workload, 'x' || j AS dim, list_contains(kept, j) AS independent FROM (
WITH RECURSIVE m AS MATERIALIZED (SELECT [{rho}] AS rho, list_transform(list_sort([{spread}], 'DESC'), lambda x: x.j) AS dims FROM ({w.sql})),
t AS (SELECT 0 AS step, []::INT[] AS kept UNION ALL
  SELECT step + 1, CASE WHEN len(list_filter(kept, lambda x: coalesce(rho[x * {d} + dims[step + 1] + 1], 0) >= {tau})) = 0 THEN list_append(kept, dims[step + 1]) ELSE kept END FROM t, m WHERE step < {d})
SELECT kept FROM t WHERE step = {d}), (SELECT unnest(range({d}))::INT AS j)"""
