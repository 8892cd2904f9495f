"""SQL twins of the methods, from the definitions: plain joins and enumeration, no closed forms and no index tricks."""

from __future__ import annotations

from sgmatch.plans.query import DEFAULT_SHAPES, QueryGraph


def graph(min_qty: float = 25, flag: str | None = "R", max_part: int | None = None, label: str = "p_type") -> str:
    where = f"l_quantity >= {min_qty}" + (f" AND l_returnflag = '{flag}'" if flag else "") + (f" AND l_partkey < {max_part}" if max_part else "")
    return f"""WITH RECURSIVE f AS (SELECT DISTINCT l_orderkey o, l_partkey p FROM lineitem WHERE {where}),
e AS (SELECT DISTINCT a.p src, b.p dst FROM f a JOIN f b ON a.o = b.o AND a.p < b.p),
x AS (SELECT src a, dst b FROM e UNION ALL SELECT dst, src FROM e),
v AS (SELECT DISTINCT a vid, {label} vlabel FROM x JOIN part ON p_partkey = a),
deg AS (SELECT a vid, count(*) degree FROM x GROUP BY 1)"""


def pairs(r: int) -> str:
    """pr(a, b, dist): ordered pairs within r hops."""
    out = ", h1 AS (SELECT a, b FROM x)"
    for d in range(2, r + 1):
        out += f", h{d} AS (SELECT DISTINCT p.a, q.b FROM h{d - 1} p JOIN x q ON p.b = q.a WHERE p.a <> q.b)"
    return out + ", pr AS MATERIALIZED (SELECT a, b, min(d) dist FROM (" + " UNION ALL ".join(f"SELECT a, b, {d} d FROM h{d}" for d in range(1, r + 1)) + ") GROUP BY 1, 2)"


def balls(k: int) -> str:
    return f", ball AS (SELECT a v, b m FROM pr WHERE dist <= {k} UNION ALL SELECT vid, vid FROM v)"


def regions(reach: int, union: bool = False) -> str:
    p = f"(SELECT a, b, dist FROM pr WHERE a < b AND dist <= {reach})"
    if union:
        return f", reg AS MATERIALIZED (SELECT DISTINCT p.a, p.b, q.m x FROM {p} p JOIN ball q ON q.v = p.a OR q.v = p.b)"
    return f", reg AS MATERIALIZED (SELECT p.a, p.b, q.m x FROM {p} p JOIN ball q ON q.v = p.a JOIN ball r ON r.v = p.b AND r.m = q.m)"


ARCS = ", ra AS MATERIALIZED (SELECT r.a, r.b, r.x, s.x y FROM reg r JOIN x ON x.a = r.x JOIN reg s ON s.a = r.a AND s.b = r.b AND s.x = x.b)"

#: Occurrences of a shape in a relation of arcs {t}(keys, x, y), by enumeration; {k}: equality of the keys, {g}: the keys.
ENUMERATED = {
    "triangle": "SELECT {g}, count(*) n FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.y AND q.y > p.y JOIN {t} r ON {kpr} AND r.x = p.x AND r.y = q.y WHERE p.x < p.y GROUP BY {g}",
    "cycle4": "SELECT {g0}, sum(c * (c - 1) // 2) // 2 n FROM (SELECT {g}, p.y u, q.y w, count(*) c FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.x AND p.y < q.y GROUP BY {g}, p.y, q.y) GROUP BY {g0}",
    "star3": "SELECT {g0}, sum(d * (d - 1) * (d - 2) // 6) n FROM (SELECT {g}, p.x, count(*) d FROM {t} p GROUP BY {g}, p.x) GROUP BY {g0}",
    "star4": "SELECT {g0}, sum(d * (d - 1) * (d - 2) * (d - 3) // 24) n FROM (SELECT {g}, p.x, count(*) d FROM {t} p GROUP BY {g}, p.x) GROUP BY {g0}",
    "path3": "SELECT {g}, count(*) n FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.y AND q.y <> p.x JOIN {t} r ON {kpr} AND r.x = q.y AND r.y <> p.y WHERE p.x < r.y GROUP BY {g}",
    "path4": "SELECT {g}, count(*) n FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.y AND q.y <> p.x JOIN {t} r ON {kpr} AND r.x = q.y AND r.y <> p.y AND r.y <> p.x JOIN {t} s ON {kps} AND s.x = r.y AND s.y <> q.y AND s.y <> p.y WHERE p.x < s.y GROUP BY {g}",
    "fork": "SELECT {g}, count(*) n FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.x AND q.y > p.y JOIN {t} r ON {kpr} AND r.x = p.x AND r.y <> p.y AND r.y <> q.y JOIN {t} s ON {kps} AND s.x = r.y AND s.y <> p.x AND s.y <> p.y AND s.y <> q.y GROUP BY {g}",
    "paw": "SELECT {g}, count(*) n FROM {t} p JOIN {t} q ON {kpq} AND q.x = p.x AND q.y > p.y JOIN {t} r ON {kpr} AND r.x = p.y AND r.y = q.y JOIN {t} s ON {kps} AND s.x = p.x AND s.y <> p.y AND s.y <> q.y GROUP BY {g}",
}


def counted(shape: str, table: str, keys: tuple[str, ...]) -> str:
    eq = lambda a, b: " AND ".join(f"{a}.{k} = {b}.{k}" for k in keys)
    return ENUMERATED[shape].format(t=table, g=", ".join(f"p.{k}" for k in keys), g0=", ".join(keys), kpq=eq("p", "q"), kpr=eq("p", "r"), kps=eq("p", "s"))


def index(k: int = 2, reach: int = 2, shapes=DEFAULT_SHAPES, union: bool = False) -> str:
    """idx(a, b, dist, label_a, label_b, oc_...)."""
    out = pairs(max(k, reach)) + balls(k) + regions(reach, union) + ARCS
    for s in shapes:
        out += f", n_{s} AS MATERIALIZED ({counted(s, 'ra', ('a', 'b'))})"
    cols = ", ".join(f"CAST(coalesce(n_{s}.n, 0) AS BIGINT) oc_{s}" for s in shapes)
    join = " ".join(f"LEFT JOIN n_{s} ON n_{s}.a = pr.a AND n_{s}.b = pr.b" for s in shapes)
    return out + f", idx AS MATERIALIZED (SELECT pr.a, pr.b, CAST(pr.dist AS INT) dist, va.vlabel label_a, vb.vlabel label_b, {cols} FROM pr JOIN v va ON va.vid = pr.a JOIN v vb ON vb.vid = pr.b {join} WHERE pr.a < pr.b AND pr.dist <= {reach})"


def both(shapes=DEFAULT_SHAPES) -> str:
    oc = "".join(f", oc_{s}" for s in shapes)
    return f", ib AS (SELECT a, b, dist, label_a, label_b{oc} FROM idx UNION ALL SELECT b, a, dist, label_b, label_a{oc} FROM idx)"


def values(rows: list[tuple], names: str) -> str:
    lit = lambda x: f"'{x}'" if isinstance(x, str) else str(x)
    return f"(VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS {names}"


def verdicts(q: QueryGraph, k: int, reach: int, shapes=DEFAULT_SHAPES, tests=("dist", "oc")) -> str:
    """vd(qid, vid, ok): every need has a witness."""
    qs = ", ".join(f"q_{s}" for s in shapes)
    cond = ("AND ib.dist <= n.d " if "dist" in tests else "") + ("".join(f"AND ib.oc_{s} >= n.q_{s} " for s in shapes) if "oc" in tests else "")
    cand = f", ql AS (SELECT * FROM {values(list(enumerate(q.labels)), 't(qid, lab)')}), cand AS (SELECT qid, vid FROM ql JOIN v ON vlabel = lab)"
    return cand + f""", need AS (SELECT * FROM {values(q.needs(k, reach, shapes), f't(qid, qlabel, no, lbl, d, {qs})')}),
vd AS (SELECT qid, vid, NOT EXISTS (SELECT 1 FROM need n WHERE n.qid = cand.qid AND NOT EXISTS (SELECT 1 FROM ib WHERE ib.a = cand.vid AND ib.label_b = n.lbl {cond})) ok FROM cand)"""


def fits(q: QueryGraph, k: int, reach: int, shapes=DEFAULT_SHAPES) -> str:
    """mf(qid, gid, vid): close vertices that no query vertex can stand for."""
    qs = ", ".join(f"q_{s}" for s in shapes)
    cond = "".join(f" AND t.q_{s} <= ib.oc_{s}" for s in shapes)
    return f""", fit AS (SELECT * FROM {values(q.fits(k, reach, shapes), f't(qid, uid, lbl, qd, {qs})')}),
mf AS (SELECT vd.qid, ib.a gid, ib.b vid FROM vd JOIN ib ON ib.a = vd.vid WHERE ok AND NOT EXISTS (SELECT 1 FROM fit t WHERE t.qid = vd.qid AND t.lbl = ib.label_b AND t.qd >= ib.dist{cond}))"""


def matches(q: QueryGraph, induced: bool = False, vertices: str = "v", arcs: str = "x") -> str:
    """Self-joins only: labels, adjacency, distinctness."""
    order, parts, done = q.order(), [], []
    for i in order:
        on = [f"v{i}.vlabel = '{q.labels[i]}'"] + [f"v{i}.vid <> v{j}.vid" for j in done]
        join = ""
        for j in (j for j in done if j in q.neighbours(i)):
            join += f" JOIN {arcs} x{j}_{i} ON x{j}_{i}.a = v{j}.vid"
            on.append(f"v{i}.vid = x{j}_{i}.b")
        if induced:
            on += [f"NOT EXISTS (SELECT 1 FROM {arcs} z WHERE z.a = v{j}.vid AND z.b = v{i}.vid)" for j in done if j not in q.neighbours(i)]
        parts.append(f"{vertices} v{i}" if not done else f"{join} JOIN {vertices} v{i} ON {' AND '.join(on)}")
        if not done:
            first = on
        done.append(i)
    cols = ", ".join(f"v{i}.vid m{i}" for i in range(q.n))
    return f"SELECT {cols} FROM {' '.join(parts)} WHERE {' AND '.join(first)}"


def partials(q: QueryGraph, order: list[int], depth: int, verified: list[int] = (), tested: bool = False) -> str:
    """Partial matches of the first ``depth`` + 1 vertices of an order: those in ``verified`` with a true verdict of ``vd``;
    if ``tested``, none ruled out by an earlier one (``mf``)."""
    done, joins = [], ""
    for i in order[: depth + 1]:
        on = [f"v{i}.vlabel = '{q.labels[i]}'", *(f"v{i}.vid <> v{j}.vid" for j in done)]
        for j in (j for j in done if j in q.neighbours(i)):
            joins += f" JOIN x x{j}_{i} ON x{j}_{i}.a = v{j}.vid"
            on.append(f"v{i}.vid = x{j}_{i}.b")
        joins += f" JOIN v v{i} ON {' AND '.join(on)}"
        if i in verified:
            joins += f" JOIN vd d{i} ON d{i}.qid = {i} AND d{i}.vid = v{i}.vid AND d{i}.ok"
        if tested:
            for j in done:
                joins += f" LEFT JOIN mf f{j}_{i} ON f{j}_{i}.qid = {j} AND f{j}_{i}.gid = v{j}.vid AND f{j}_{i}.vid = v{i}.vid"
        done.append(i)
    gone = " AND ".join(f"f{j}_{i}.vid IS NULL" for n, i in enumerate(order[: depth + 1]) for j in order[:n]) if tested and depth else "true"
    return f"SELECT {', '.join(f'v{i}.vid m{i}' for i in done)} FROM (SELECT 1) one{joins} WHERE {gone}"


def unit_matches(q: QueryGraph, units: list[tuple], anchors: list[int], steps: dict[int, list[tuple[int, list[int]]]], rho: float) -> str:
    """The greedy unit matcher over ``deg``, ``tri`` and ``x``: candidates that lack little, then the best neighbour of the
    nearest matched vertex, one by one."""
    rows = [(v, lab, d, e, int(rho * d)) for v, lab, d, e, _ in units]
    wants = [(v, lab, n) for v, _, _, _, m in units for lab, n in m.items()]
    out = f""", nl AS (SELECT x.a vid, w.vlabel lbl, count(*) n FROM x JOIN v w ON w.vid = x.b GROUP BY 1, 2),
u AS (SELECT * FROM {values(rows, 't(qid, lab, d, ne, slack)')}), ul AS (SELECT * FROM {values(wants, 't(qid, lbl, n)')}),
lack AS (SELECT u.qid, v.vid, sum(greatest(0, ul.n - coalesce(nl.n, 0))) m3 FROM u JOIN v ON v.vlabel = u.lab JOIN ul ON ul.qid = u.qid LEFT JOIN nl ON nl.vid = v.vid AND nl.lbl = ul.lbl GROUP BY 1, 2),
uc AS MATERIALIZED (SELECT * FROM (SELECT u.qid, v.vid, u.slack, greatest(0, u.d - deg.degree) m1, greatest(0, u.ne - coalesce(tri.n, 0)) m2, lack.m3
  FROM u JOIN v ON v.vlabel = u.lab JOIN deg ON deg.vid = v.vid LEFT JOIN tri ON tri.c = v.vid JOIN lack ON lack.qid = u.qid AND lack.vid = v.vid) WHERE m1 <= slack AND m2 <= slack AND m3 <= slack)"""
    last = []
    for first in anchors:
        out += f", f{first}_0 AS (SELECT vid m{first} FROM uc WHERE qid = {first})"
        done = [first]
        for n, (i, back) in enumerate(steps[first], 1):
            names = ", ".join(f"f.m{j}" for j in done)
            apart = " AND ".join(f"c.vid <> f.m{j}" for j in done)
            out += f""", f{first}_{n} AS (SELECT {names}, c.vid m{i} FROM f{first}_{n - 1} f JOIN x ON x.a = f.m{back[0]} JOIN uc c ON c.qid = {i} AND c.vid = x.b WHERE {apart}
QUALIFY row_number() OVER (PARTITION BY {names} ORDER BY c.m1 + c.m2 + c.m3, c.vid) = 1)"""
            done.append(i)
        last.append(f"SELECT {', '.join(f'm{i}' for i in range(q.n))} FROM f{first}_{len(done) - 1}")
    wrong = " + ".join(f"CASE WHEN EXISTS (SELECT 1 FROM x WHERE x.a = z.m{a} AND x.b = z.m{b}) THEN 0 ELSE 1 END" for a, b in q.edges)
    return out + f", um AS (SELECT z.*, CAST({wrong} AS INT) wrong_edges FROM ({' UNION '.join(last)}) z)"
