"""The same results in DuckDB's SQL, written from the definitions and not from the Spark plans."""

from __future__ import annotations

from geosyn.operators.align import random_cuts
from geosyn.operators.sketch import PRIME, WORDS, coefficients

R = "round({0}, 4) + 0.0 AS {1}"


def r(expr: str, name: str, places: int = 4) -> str:
    return f"round({expr}, {places}) + 0.0 AS {name}"


X = "date_diff('microsecond', TIMESTAMP '2024-01-01 00:00:00', ts) / 3.6e9"


def file_of(files) -> str:
    return {"day": "strftime(ts, '%Y-%m-%d')", "type": "event_type"}.get(files) or f"CAST(event_id % {files} AS VARCHAR)"


def pts(files=8) -> str:
    return f"p AS (SELECT {file_of(files)} AS file_id, event_id AS id, {X} AS x, value AS y FROM events WHERE ts IS NOT NULL AND value IS NOT NULL AND NOT isnan(value))"


LINES = "p AS (SELECT CAST(l_orderkey % 20 AS VARCHAR) AS file_id, date_diff('microsecond', TIMESTAMP '1995-01-01 00:00:00', l_shipdate) / 8.64e10 AS x, l_extendedprice AS y FROM lineitem)"


def rect(kind: str, files="day", name: str = "bx") -> str:
    return f"{name} AS (SELECT {file_of(files)} AS file_id, event_id AS id, {X} AS xlo, {X} + 2 + event_id % 5 AS xhi, value AS ylo, value + 5 + user_id % 20 AS yhi FROM events WHERE event_type = '{kind}')"


def wide(hi: str, lo: str) -> str:
    return f"CASE WHEN {hi} > {lo} THEN {hi} ELSE {lo} + 1e-9 * greatest(1.0::DOUBLE, abs({lo})) END"


def bound(ix: str, a: str, b: str, g: int) -> str:
    return f"CASE WHEN {ix} >= {g} THEN {b} ELSE {a} + ({ix}) * (({b} - {a}) / {g}::DOUBLE) END"


def hist(g: int = 16) -> str:
    """h(syn_id, ix, lo, hi, v) from p."""
    return f"""e AS (SELECT file_id, min(y) AS a, {wide('max(y)', 'min(y)')} AS b FROM p GROUP BY file_id),
        cn AS (SELECT file_id, CAST(least(floor((y - a) / ((b - a) / {g})), {g - 1}) AS INTEGER) AS ix, count(*) AS n FROM p JOIN e USING (file_id) GROUP BY 1, 2),
        h AS (SELECT e.file_id AS syn_id, CAST(i.range AS INTEGER) AS ix, {bound('i.range', 'a', 'b', g)} AS lo, {bound('i.range + 1', 'a', 'b', g)} AS hi, coalesce(n, 0) AS v
              FROM e CROSS JOIN range({g}) i LEFT JOIN cn ON cn.file_id = e.file_id AND cn.ix = i.range)"""


def hist2(rx: int, ry: int) -> str:
    """g(syn_id, ix, iy, xlo, xhi, ylo, yhi, v) from p."""
    return f"""e AS (SELECT file_id, min(x) AS x0, {wide('max(x)', 'min(x)')} AS x1, min(y) AS y0, {wide('max(y)', 'min(y)')} AS y1 FROM p GROUP BY file_id),
        cn AS (SELECT file_id, CAST(least(floor((x - x0) / ((x1 - x0) / {rx})), {rx - 1}) AS INTEGER) AS ix, CAST(least(floor((y - y0) / ((y1 - y0) / {ry})), {ry - 1}) AS INTEGER) AS iy, count(*) AS v FROM p JOIN e USING (file_id) GROUP BY 1, 2, 3),
        g AS (SELECT file_id AS syn_id, ix, iy, {bound('ix', 'x0', 'x1', rx)} AS xlo, {bound('ix + 1', 'x0', 'x1', rx)} AS xhi, {bound('iy', 'y0', 'y1', ry)} AS ylo, {bound('iy + 1', 'y0', 'y1', ry)} AS yhi, v FROM cn JOIN e USING (file_id))"""


def lay(m: int, src: str = "h", name: str = "lay", lo: str = "lo", hi: str = "hi") -> str:
    """Uniform layout of m buckets over the sources' range."""
    return f"""{name}0 AS (SELECT min({lo}) AS a, max({hi}) AS b FROM {src}),
        {name} AS (SELECT CAST(range AS INTEGER) AS b_ix, a + range * ((b - a) / {m}) AS lo, CASE WHEN range = {m - 1} THEN b ELSE a + (range + 1) * ((b - a) / {m}) END AS hi FROM {name}0 CROSS JOIN range({m}))"""


OVER = "(least(h.hi, l.hi) - greatest(h.lo, l.lo))"
MEET = "h.lo < l.hi AND l.lo < h.hi"
MERGED = f"mg AS (SELECT l.b_ix, any_value(l.lo) AS lo, any_value(l.hi) AS hi, coalesce(sum(h.v * ({OVER} / (h.hi - h.lo))), 0.0) AS v FROM lay l LEFT JOIN h ON {MEET} GROUP BY l.b_ix)"
MERGED2 = """mg AS (SELECT xl.b_ix AS ix, yl.b_ix AS iy, any_value(xl.lo) AS xlo, any_value(xl.hi) AS xhi, any_value(yl.lo) AS ylo, any_value(yl.hi) AS yhi,
             sum(g.v * ((least(g.xhi, xl.hi) - greatest(g.xlo, xl.lo)) / (g.xhi - g.xlo)) * ((least(g.yhi, yl.hi) - greatest(g.ylo, yl.lo)) / (g.yhi - g.ylo))) AS v
             FROM g JOIN xl ON g.xlo < xl.hi AND xl.lo < g.xhi JOIN yl ON g.ylo < yl.hi AND yl.lo < g.yhi GROUP BY 1, 2)"""


def lay2(m: int) -> str:
    return lay(m, "g", "xl", "xlo", "xhi") + ", " + lay(m, "g", "yl", "ylo", "yhi")


def u(prime: int) -> str:
    return f"((q * {prime}) % 10007) / 10007.0::DOUBLE"


def qs(n: int, x0=0.0, x1=720.0, y0=0.0, y1=500.0) -> str:
    w, h = x1 - x0, y1 - y0
    xlo, ylo = f"({x0}::DOUBLE + {u(7919)} * {w * 2 / 3!r}::DOUBLE)", f"({y0}::DOUBLE + {u(6271)} * {h * 2 / 3!r}::DOUBLE)"
    return f"q AS (SELECT q AS q_id, {xlo} AS xlo, {xlo} + ({u(4001)} + 0.01::DOUBLE) * {w / 3.03!r}::DOUBLE AS xhi, {ylo} AS ylo, {ylo} + ({u(9173)} + 0.01::DOUBLE) * {h / 3.03!r}::DOUBLE AS yhi FROM (SELECT range AS q FROM range({n})))"


EXACT1 = "ex AS (SELECT q_id, count(p.y) AS exact FROM q LEFT JOIN p ON p.y >= q.ylo AND p.y < q.yhi GROUP BY q_id)"
QOVER = "(least(l.hi, q.yhi) - greatest(l.lo, q.ylo))"
ESTQ = f"est AS (SELECT q_id, coalesce(sum(l.v * {QOVER} / (l.hi - l.lo)), 0.0) AS est FROM q LEFT JOIN mg l ON l.lo < q.yhi AND q.ylo < l.hi GROUP BY q_id)"


def area(upper: str, power: str, n: int = 64) -> str:
    coef = f"CASE WHEN i = 0 OR i = {n} THEN 1.0 WHEN i % 2 = 1 THEN 4.0 ELSE 2.0 END"
    return f"(list_sum(list_transform(range(0, {n + 1}), lambda i: ({coef})::DOUBLE * pow(cos(i * ({upper} / {n})), {power}))) * ({upper} / {n}) / 3)"


def err(rho: str, shape: str) -> str:
    cap = f"least(pi() / 2, 12.0::DOUBLE / sqrt(2 * {shape}))"
    top = f"least(asin(least({rho}, 1.0::DOUBLE)), {cap})"
    return f"CASE WHEN {rho} >= 1 THEN 0.0 WHEN {rho} <= 0 THEN 1.0 ELSE greatest(0.0::DOUBLE, 1 - {area(top, f'(2 * {shape} - 1)')} / {area(cap, f'(2 * {shape} - 1)')}) END"


def skew(src: str, mid: str = "median", agg: str = "median", key: str = "syn_id", where: str = "") -> str:
    return f"dn AS (SELECT {key}, d FROM {src} {where}), ce AS (SELECT {key}, {mid}(d) AS med FROM dn GROUP BY 1), sk AS (SELECT {key}, any_value(med) AS med, {agg}(abs(d - med)) AS spread FROM dn JOIN ce USING ({key}) GROUP BY 1)"


D1 = "(SELECT syn_id, v / (hi - lo) AS d FROM h)"
D2 = "(SELECT syn_id, v / ((xhi - xlo) * (yhi - ylo)) AS d FROM g)"
H8 = f"WITH {pts(8)}, {hist()}"
H2 = f"WITH {pts(8)}, {hist2(16, 16)}"


def at(c: str, base: float, step: float, n: int) -> str:
    return f"greatest(0, least(floor(({c} - {base}::DOUBLE) / {step!r}::DOUBLE), {n - 1}))::INTEGER"


def geom(kind: str, rx: int, ry: int, name: str, box: str) -> str:
    cw, ch = 740.0 / rx, 540.0 / ry
    ow = f"greatest(0.0::DOUBLE, least(xhi, ix * {cw!r}::DOUBLE + {cw!r}::DOUBLE) - greatest(xlo, ix * {cw!r}::DOUBLE))"
    oh = f"greatest(0.0::DOUBLE, least(yhi, iy * {ch!r}::DOUBLE + {ch!r}::DOUBLE) - greatest(ylo, iy * {ch!r}::DOUBLE))"
    inx = f"((({at('xlo', 0.0, cw, rx)}) = ix)::INT + (({at('xhi', 0.0, cw, rx)}) = ix)::INT)"
    iny = f"((({at('ylo', 0.0, ch, ry)}) = iy)::INT + (({at('yhi', 0.0, ch, ry)}) = iy)::INT)"
    return f"""{rect(kind, 'day', box)}, {name} AS (SELECT file_id AS syn_id, ix, iy, sum({inx} * {iny})::DOUBLE AS c, sum({ow} * {oh} / ({cw!r}::DOUBLE * {ch!r}::DOUBLE)) AS o, sum({iny} * {ow} / {cw!r}::DOUBLE) AS h, sum({inx} * {oh} / {ch!r}::DOUBLE) AS v
        FROM (SELECT *, unnest(range({at('ylo', 0.0, ch, ry)}, {at('yhi', 0.0, ch, ry)} + 1))::INTEGER AS iy FROM (SELECT *, unnest(range({at('xlo', 0.0, cw, rx)}, {at('xhi', 0.0, cw, rx)} + 1))::INTEGER AS ix FROM {box})) GROUP BY 1, 2, 3)"""


def prio(key: str) -> str:
    return f"(({key}) * 2654435761) % 4294967296"


BOXPAIRS = "a.xlo <= b.xhi AND b.xlo <= a.xhi AND a.ylo <= b.yhi AND b.ylo <= a.yhi"


def cells_sql() -> str:
    return "b AS (SELECT lo AS b FROM h UNION SELECT hi FROM h), c AS (SELECT b AS lo, lead(b) OVER (ORDER BY b) AS hi, row_number() OVER (ORDER BY b) - 1 AS ix FROM b)"


CELLV = f"""{H8}, {cells_sql()}, s AS (SELECT c.ix, c.lo, c.hi, count(h.v) AS n, coalesce(sum(h.v / (h.hi - h.lo)), 0.0) AS d FROM c LEFT JOIN h ON h.lo < c.hi AND c.lo < h.hi WHERE c.hi IS NOT NULL GROUP BY 1, 2, 3)
    SELECT ix::INTEGER AS ix, {r('lo', 'lo')}, {r('hi', 'hi')}, {r('d', 'd')}, {r('d * (hi - lo)', 'v')}, n AS n_sources FROM s"""

EDGES = "ed AS (SELECT b, row_number() OVER (ORDER BY b) - 1 AS i FROM (SELECT lo AS b FROM h UNION SELECT hi FROM h))"


def steps(m, scored: str) -> str:
    """lay(b_ix, lo, hi): bounds go one by one, the one of least score first, until m ranges are left. ``scored`` gives step, i, p, n, score of every inner bound i
    between its neighbours p and n, from now(step, i, p, n). It recomputes each score in each step."""
    return f"""st AS (SELECT 0 AS step, i FROM ed UNION ALL
        SELECT step + 1, i FROM (SELECT step, i, first_value(i) OVER (ORDER BY round(score, 9) NULLS LAST, p) AS victim FROM (
            WITH now AS (SELECT step, i, lag(i) OVER (ORDER BY i) AS p, lead(i) OVER (ORDER BY i) AS n FROM st) {scored}))
        WHERE i <> victim AND step < (SELECT count(*) - 1 FROM ed) - {m}),
        kept AS (SELECT b, row_number() OVER (ORDER BY b) - 1 AS k FROM st JOIN ed USING (i) WHERE step = (SELECT max(step) FROM st)),
        lay AS (SELECT a.k::INTEGER AS b_ix, a.b AS lo, z.b AS hi FROM kept a JOIN kept z ON z.k = a.k + 1)"""


BY_COST = """SELECT now.step, now.i, now.p, now.n, w.f - l.f - r.f AS score FROM now LEFT JOIN cost l ON l.ia = now.p AND l.ib = now.i LEFT JOIN cost r ON r.ia = now.i AND r.ib = now.n
        LEFT JOIN cost w ON w.ia = now.p AND w.ib = now.n"""


def data_driven(m=24, weight: float = 0.5, base: str = "target", scale: str = "none") -> str:
    """lay by the weighted objective, from h: the cost of every range between two bounds, then one step at a time."""
    over = "(least(s.hi, rg.hi) - greatest(s.lo, rg.lo))"
    by = "(rg.hi - rg.lo)" if base == "target" else "(s.hi - s.lo)"
    top = "/ (SELECT max(v / (hi - lo)) FROM h)" if scale == "max" else ""
    return f"""{EDGES}, {skew(D1)}, src AS (SELECT lo, hi, v / (hi - lo) {top} AS d, 0.5::DOUBLE / (spread / (med + 1e-6::DOUBLE) + 1e-6::DOUBLE) + 1 AS shape FROM h JOIN sk USING (syn_id)),
        rg AS (SELECT a.i AS ia, z.i AS ib, a.b AS lo, z.b AS hi FROM ed a JOIN ed z ON a.i < z.i),
        met AS (SELECT ia, ib, d, {over} / {by} AS rho, shape, row_number() OVER (PARTITION BY ia, ib ORDER BY d) AS k, count(*) OVER (PARTITION BY ia, ib) AS c FROM rg JOIN src s ON s.lo < rg.hi AND rg.lo < s.hi),
        cost AS (SELECT ia, ib, coalesce(f, 0.0) AS f FROM rg LEFT JOIN (SELECT ia, ib, {weight}::DOUBLE * sum({err('rho', 'shape')}) + {1 - weight}::DOUBLE * sum(d * (2 * k - c - 1)) AS f FROM met GROUP BY 1, 2) USING (ia, ib)),
        {steps(m, BY_COST)}"""


def voptimal(m=24) -> str:
    cell = "c AS (SELECT a.i, a.b AS lo, z.b AS hi, coalesce(sum(h.v / (h.hi - h.lo)), 0.0) AS d FROM ed a JOIN ed z ON z.i = a.i + 1 LEFT JOIN h ON h.lo < z.b AND a.b < h.hi GROUP BY 1, 2, 3)"
    return f"""{EDGES}, {cell}, cost AS (SELECT a.i AS ia, z.i AS ib, greatest(0.0::DOUBLE, sum((hi - lo) * d * d) - pow(sum((hi - lo) * d), 2) / sum(hi - lo)) AS f FROM ed a JOIN ed z ON a.i < z.i JOIN c ON c.i >= a.i AND c.i < z.i GROUP BY 1, 2),
        {steps(m, BY_COST)}"""


def query_driven(m=24, train: str = "q_id % 43 = 0") -> str:
    """lay by the summed error of the training queries q; masses at bounds are those of the sources."""
    mass = "ms AS (SELECT a.i, a.b, coalesce(sum(h.v * (least(h.hi, a.b) - h.lo) / (h.hi - h.lo)), 0.0) AS mass FROM ed a LEFT JOIN h ON h.lo < a.b GROUP BY 1, 2)"
    ends = f"""tq AS (SELECT q_id, greatest(ylo, (SELECT min(b) FROM ed)) AS a, least(greatest(yhi, (SELECT min(b) FROM ed)), (SELECT max(b) FROM ed)) AS z FROM q WHERE {train}),
        ends AS (SELECT q_id, -1 AS sign, least(a, (SELECT max(b) FROM ed)) AS x FROM tq UNION ALL SELECT q_id, 1, z FROM tq),
        truth AS (SELECT q_id, sum(sign * val) AS t FROM (SELECT q_id, sign, l.mass + (r.mass - l.mass) * (x - l.b) / (r.b - l.b) AS val FROM ends JOIN ms l ON l.b <= x JOIN ms r ON r.i = l.i + 1 AND (x < r.b OR (x = r.b AND r.i = (SELECT max(i) FROM ed)))) GROUP BY 1)"""
    # answers of the present layout, and of the layout without i for those ends that lie between p and n
    scored = """, seg AS (SELECT l.i AS li, l.b AS lb, l.mass AS lm, r.b AS rb, r.mass AS rm FROM now JOIN ms l ON l.i = now.i JOIN ms r ON r.i = now.n),
            here AS (SELECT q_id, sign, x, lm + (rm - lm) * (x - lb) / (rb - lb) AS val FROM ends JOIN seg ON lb <= x AND (x < rb OR (x = rb AND rb = (SELECT max(b) FROM ed)))),
            err0 AS (SELECT q_id, sum(sign * val) - any_value(t) AS e FROM here JOIN truth USING (q_id) GROUP BY 1),
            gap AS (SELECT now.step, now.i, now.p, now.n, l.b AS lb, l.mass AS lm, r.b AS rb, r.mass AS rm FROM now LEFT JOIN ms l ON l.i = now.p LEFT JOIN ms r ON r.i = now.n),
            chg AS (SELECT gap.i, q_id, sum(sign * (lm + (rm - lm) * (x - lb) / (rb - lb) - val)) AS c FROM gap JOIN here ON x > lb AND x < rb GROUP BY 1, 2),
            dl AS (SELECT chg.i, sum(abs(e + c) - abs(e)) AS f FROM chg JOIN err0 USING (q_id) GROUP BY 1)
            SELECT gap.step, gap.i, gap.p, gap.n, CASE WHEN p IS NULL OR n IS NULL THEN NULL ELSE coalesce(f, 0.0) END AS score FROM gap LEFT JOIN dl USING (i)"""
    return f"{EDGES}, {mass}, {ends}, {steps(m, scored)}"


def layout_sql(lay_sql: str, more: str = "") -> str:
    return f"{H8.replace('WITH ', 'WITH RECURSIVE ', 1)}{more}, {lay_sql}, {MERGED} SELECT b_ix, {r('lo', 'lo')}, {r('hi', 'hi')}, {r('v', 'v')} FROM mg"


RATES = (1, 2, 5, 10, 15, 20, 30, 40, 50, 60, 80, 100)


def by_rate(cols: str) -> str:
    parts = []
    for rate in (0.05, 0.1, 0.25, 0.5):
        parts.append(f"""SELECT {round(rate * 100)} AS pct, avg(abs(est - exact) / greatest(exact, 1)) AS are, avg(abs(est - exact)) AS abs, count(*) FILTER (exact = 0) AS n_zero FROM (
            SELECT q_id, coalesce(sum(m.v * (least(m.hi, q.yhi) - greatest(m.lo, q.ylo)) / (m.hi - m.lo)), 0.0) AS est FROM q LEFT JOIN (
                SELECT l.b_ix, any_value(l.lo) AS lo, any_value(l.hi) AS hi, sum(h.v * {OVER} / (h.hi - h.lo)) AS v FROM (
                    SELECT k AS b_ix, a + k * ((b - a) / m) AS lo, CASE WHEN k = m - 1 THEN b ELSE a + (k + 1) * ((b - a) / m) END AS hi FROM (
                        SELECT a, b, m, unnest(range(m)) AS k FROM (SELECT min(lo) AS a, max(hi) AS b FROM h), (SELECT ceil({rate}::DOUBLE * (count(*) - 1) - 1e-9)::BIGINT AS m FROM (SELECT lo FROM h UNION SELECT hi FROM h)))) l
                JOIN h ON {MEET} GROUP BY l.b_ix) m ON m.lo < q.yhi AND q.ylo < m.hi GROUP BY q_id) JOIN ex USING (q_id)""")
    return f"{H8}, {qs(200)}, {EXACT1}, t AS ({' UNION ALL '.join(parts)}) SELECT pct::INTEGER AS pct, {cols} FROM t"


def sketch_sql(files) -> str:
    """Counters from dyadic covers by recursion over levels: a node is in the cover if it lies inside and its parent does not."""
    levels, n = 8, 128
    unit = lambda c, hi: f"greatest(0, least(floor({c} / {hi}::DOUBLE * {n - 1}), {n - 1}))::BIGINT * 2"
    co = coefficients(8, 1)

    def poly(c):
        v = f"{c[0]}::HUGEINT"
        for k in c[1:]:
            v = f"(({v} * node + {k}) % {PRIME})"
        return f"(1 - 2 * ({v} % 2))"

    def nodes(lo, hi):
        return f"""(SELECT id, level, k, ({1 << levels} >> level) + k AS node FROM u, range(0, {levels + 1}) t(level), range(0, 256) s(k)
            WHERE k < ({1 << levels} >> level) AND (k << level) >= {lo} AND ((k + 1) << level) - 1 <= {hi} AND NOT (((k >> 1) << (level + 1)) >= {lo} AND (((k >> 1) + 1) << (level + 1)) - 1 <= {hi} AND level < {levels}))"""

    def ends(lo, hi):
        return f"(SELECT id, ({1 << levels} >> level) + ({lo} >> level) AS node FROM u, range(0, {levels + 1}) t(level) UNION ALL SELECT id, ({1 << levels} >> level) + ({hi} >> level) FROM u, range(0, {levels + 1}) t(level))"

    axes = []
    for d, j in (("x", 0), ("y", 1)):
        cols = ", ".join(f"sum({poly(co[2 * t + j])})::BIGINT AS {d}i{t}" for t in range(8))
        cole = ", ".join(f"sum({poly(co[2 * t + j])})::BIGINT AS {d}e{t}" for t in range(8))
        axes.append(f"{d}i AS (SELECT id, {cols} FROM {nodes(d + 'lo', d + 'hi')} GROUP BY id), {d}e AS (SELECT id, {cole} FROM {ends(d + 'lo', d + 'hi')} GROUP BY id)")
    rows = " UNION ALL ".join(f"SELECT file_id, {t} AS inst, '{a}{b}' AS word, sum(x{a.lower()}{t} * y{b.lower()}{t}) AS counter FROM j GROUP BY file_id" for t in range(8) for a, b in WORDS)
    return f"""WITH {rect('click', files)}, u AS (SELECT file_id, id, {unit('xlo', 740.0)} AS xlo, {unit('xhi', 740.0)} AS xhi, {unit('ylo', 540.0)} AS ylo, {unit('yhi', 540.0)} AS yhi FROM bx), {', '.join(axes)},
        j AS (SELECT * FROM u JOIN xi USING (id) JOIN xe USING (id) JOIN yi USING (id) JOIN ye USING (id)), w AS ({rows})"""


def lloyd() -> str:
    cs = [(100.0, 20.0), (300.0, 60.0), (500.0, 120.0), (650.0, 30.0)]
    vals = ", ".join(f"({k}, {x}::DOUBLE, {y}::DOUBLE)" for k, (x, y) in enumerate(cs))
    return f"""WITH {pts(4)}, {hist2(12, 12)}, c(c, cx, cy) AS (VALUES {vals}), t AS (SELECT syn_id, ix, iy, (xlo + xhi) / 2 AS x, (ylo + yhi) / 2 AS y, v FROM g),
        n AS (SELECT t.*, c.c, row_number() OVER (PARTITION BY syn_id, ix, iy ORDER BY pow(x - cx, 2) + pow(y - cy, 2), c.c) AS rn FROM t CROSS JOIN c)
        SELECT c::INTEGER AS c, {r('sum(v * x) / sum(v)', 'x', 3)}, {r('sum(v * y) / sum(v)', 'y', 3)}, sum(v)::BIGINT AS w FROM n WHERE rn = 1 GROUP BY c"""


def _random_layout() -> str:
    # the cut points depend on the data's range only by scale: the generator's fractions are fixed
    fr = [0.0, *random_cuts(0.0, 1.0, 12, 3), 1.0]
    vals = ", ".join(f"({k}, {fr[k]!r}::DOUBLE, {fr[k + 1]!r}::DOUBLE)" for k in range(12))
    return f"rl(b_ix, f0, f1) AS (VALUES {vals}), lay AS (SELECT b_ix::INTEGER AS b_ix, CASE WHEN f0 = 0 THEN a ELSE a + (b - a) * f0 END AS lo, CASE WHEN f1 = 1 THEN b ELSE a + (b - a) * f1 END AS hi FROM rl CROSS JOIN (SELECT min(lo) AS a, max(hi) AS b FROM h))"


GC = geom("click", 8, 8, "g", "bx")
LI = "li AS (SELECT l_orderkey * 8 + l_linenumber AS id, CAST(l_orderkey % 8 AS VARCHAR) AS file_id, l_returnflag, l_extendedprice AS y FROM lineitem)"
STRAT = f"st AS (SELECT *, count(*) OVER (PARTITION BY file_id, l_returnflag) AS big_n, row_number() OVER (PARTITION BY file_id, l_returnflag ORDER BY {prio('id')}, id, y) AS rn FROM li)"
UNI = f"un AS (SELECT *, {prio('id')} AS prio, count(*) OVER (PARTITION BY file_id) AS big_n, row_number() OVER (PARTITION BY file_id ORDER BY {prio('id')}, id) AS rn FROM p)"

SQL: dict[str, str] = {
    "file_extents_day": f"WITH {pts('day')} SELECT file_id, count(*) AS n_items, {r('min(x)', 'xlo')}, {r('max(x)', 'xhi')}, {r('min(y)', 'ylo')}, {r('max(y)', 'yhi')} FROM p GROUP BY file_id",
    "file_extents_hash": f"WITH {pts(20)} SELECT file_id, count(*) AS n_items, {r('min(x)', 'xlo')}, {r('max(x)', 'xhi')}, {r('min(y)', 'ylo')}, {r('max(y)', 'yhi')} FROM p GROUP BY file_id",
    "hist1d_width": f"{H8} SELECT syn_id, ix, {r('lo', 'lo')}, {r('hi', 'hi')}, v FROM h",
    "hist1d_depth": f"""WITH {pts(8)}, b AS (SELECT file_id, list_sort(list_distinct(quantile_cont(y, [{', '.join(str(k / 16) for k in range(17))}]))) AS b FROM p GROUP BY file_id),
        n AS (SELECT p.file_id, least(len(list_filter(b, lambda e: e <= y)) - 1, len(b) - 2) AS ix, count(*) AS n FROM p JOIN b USING (file_id) GROUP BY 1, 2)
        SELECT t.file_id AS syn_id, t.ix::INTEGER AS ix, {r('b[t.ix + 1]', 'lo', 8)}, {r('b[t.ix + 2]', 'hi', 8)}, coalesce(n, 0) AS v FROM (SELECT file_id, b, unnest(range(len(b) - 1)) AS ix FROM b) t LEFT JOIN n ON n.file_id = t.file_id AND n.ix = t.ix""",
    "hist1d_fixed": f"""WITH {pts('type')}, n AS (SELECT file_id, greatest(0, least(floor(y / 20.0::DOUBLE), 24))::INTEGER AS ix, count(*) AS n FROM p GROUP BY 1, 2)
        SELECT f.file_id AS syn_id, i.range::INTEGER AS ix, i.range * 20.0::DOUBLE AS lo, (i.range + 1) * 20.0::DOUBLE AS hi, coalesce(n, 0) AS v FROM (SELECT DISTINCT file_id FROM p) f CROSS JOIN range(25) i LEFT JOIN n ON n.file_id = f.file_id AND n.ix = i.range""",
    "hist2d_grid": f"{H2} SELECT syn_id, ix, iy, {r('xlo', 'xlo')}, {r('xhi', 'xhi')}, {r('ylo', 'ylo')}, {r('yhi', 'yhi')}, v FROM g",
    "hist2d_lineitem": f"WITH {LINES}, {hist2(32, 32)} SELECT syn_id, ix, iy, {r('xlo', 'xlo', 8)}, {r('xhi', 'xhi', 8)}, {r('ylo', 'ylo', 8)}, {r('yhi', 'yhi', 8)}, v FROM g",
    "density_1d": f"{H8} SELECT syn_id, ix, {r('v / (hi - lo)', 'd')} FROM h",
    "density_2d": f"WITH {pts(8)}, {hist2(8, 8)} SELECT syn_id, ix, iy, {r('v / ((xhi - xlo) * (yhi - ylo))', 'd')} FROM g",
    "hist_totals": f"WITH {pts(8)} SELECT file_id AS syn_id, count(*) AS total, count(*) AS n_items FROM p GROUP BY file_id",
    "skewness_mad": f"{H8}, {skew(D1)} SELECT syn_id, {r('med', 'med')}, {r('spread', 'spread')}, {r('spread / (med + 1e-6)', 'dk')} FROM sk",
    "skewness_mean_abs": f"{H8}, {skew(D1, 'avg', 'avg')} SELECT syn_id, {r('med', 'med')}, {r('spread', 'spread')}, {r('spread / (med + 1e-6)', 'dk')} FROM sk",
    "skewness_nonempty": f"WITH {pts('type')}, {hist(32)}, {skew(D1, where='WHERE d > 0')} SELECT syn_id, {r('med', 'med')}, {r('spread', 'spread')}, {r('spread / (med + 1e-6)', 'dk')} FROM sk",
    "skewness_2d": f"WITH {pts(8)}, {hist2(8, 8)}, {skew(D2)} SELECT syn_id, {r('med', 'med')}, {r('spread', 'spread')}, {r('spread / (med + 1e-6)', 'dk')} FROM sk",
    "beta_shape": f"{H8}, {skew(D1, 'avg', 'avg')} SELECT syn_id, {r('spread / (med + 1e-6)', 'dk')}, {r('0.5 / (spread / (med + 1e-6) + 1e-6) + 1', 'shape')} FROM sk",
    "error_ratio": f"""{H8}, {skew(D1, 'avg', 'avg')}, sh AS (SELECT syn_id, 1.0::DOUBLE / (spread / (med + 0.01::DOUBLE) + 0.01::DOUBLE) + 1 AS shape FROM sk)
        SELECT syn_id, rho, {r('shape', 'shape')}, {r(err('rho', 'shape'), 'r')} FROM sh CROSS JOIN (SELECT range / 10.0::DOUBLE AS rho FROM range(1, 11))""",
    "error_ratio_sensitivity": f"""{H8}, {skew(D1, 'avg', 'avg')}, g AS (SELECT *, spread / (med + eps) AS dk FROM (SELECT syn_id, med, spread FROM sk) CROSS JOIN (SELECT unnest([0.5, 1.0, 2.0]::DOUBLE[]) AS k) CROSS JOIN (SELECT unnest([1e-2, 1e-4, 1e-6]::DOUBLE[]) AS eps))
        SELECT syn_id, k, eps, round(dk, 4) AS dk, round(shape, 3) AS shape, round({err('(1.0::DOUBLE / 3)', 'shape')}, 4) AS r FROM (SELECT *, k / (dk + eps) + 1 AS shape FROM g)""",
    "worked_example": f"""WITH {pts(8)}, c AS (SELECT floor(y / 15) AS ix, count(*) AS n FROM p WHERE y >= 0 AND y < 45 GROUP BY 1), b AS (SELECT range * 15.0::DOUBLE AS lo, (range + 1) * 15.0::DOUBLE AS hi, coalesce(n, 0) AS v FROM range(3) LEFT JOIN c ON ix = range),
        q(q_id, ql, qh) AS (VALUES (1::BIGINT, 0.0::DOUBLE, 5.0::DOUBLE), (2, 0.0, 15.0), (3, 5.0, 20.0)),
        m AS (SELECT q_id, shape, least(hi, qh) - greatest(lo, ql) AS o, v FROM b JOIN q ON lo < qh AND ql < hi CROSS JOIN (SELECT unnest([6.51, 52.23]::DOUBLE[]) AS shape))
        SELECT q_id, shape, {r('sum(v * o / 15)', 'ans')}, {r('sum(o * (' + err('(o / 15)', 'shape') + ')) / sum(o)', 'err')} FROM m GROUP BY 1, 2""",
    "range_answer_1d": f"{H8}, {lay(24)}, {MERGED}, {qs(200)}, {ESTQ} SELECT q_id, {r('est', 'est')} FROM est",
    "range_quality_1d": f"""{H8}, {lay(24)}, {MERGED}, {qs(200)}, {skew("(SELECT 1 AS k, v / (hi - lo) AS d FROM mg)", key='k')}, sh AS (SELECT 1.0::DOUBLE / (spread / (med + 0.01::DOUBLE) + 0.01::DOUBLE) + 1 AS shape FROM sk),
        m AS (SELECT q_id, {QOVER} AS o, {QOVER} / (l.hi - l.lo) AS rho, l.v, shape FROM q JOIN mg l ON l.lo < q.yhi AND q.ylo < l.hi CROSS JOIN sh),
        a AS (SELECT q_id, sum(v * rho) AS est, sum(o * ({err('rho', 'shape')})) / sum(o) AS err FROM m GROUP BY q_id)
        SELECT q.q_id, {r('coalesce(est, 0.0)', 'est')}, {r('coalesce(err, 0.0)', 'err')} FROM q LEFT JOIN a USING (q_id)""",
    "range_answer_2d": f"""{H2}, {lay2(12)}, {MERGED2}, {qs(100)} SELECT q_id, {r('coalesce(sum(v * ((least(m.xhi, q.xhi) - greatest(m.xlo, q.xlo)) / (m.xhi - m.xlo)) * ((least(m.yhi, q.yhi) - greatest(m.ylo, q.ylo)) / (m.yhi - m.ylo))), 0.0)', 'est', 3)}
        FROM q LEFT JOIN mg m ON m.xlo < q.xhi AND q.xlo < m.xhi AND m.ylo < q.yhi AND q.ylo < m.yhi GROUP BY q_id""",
    "range_exact_1d": f"WITH {pts(8)}, {qs(200)}, {EXACT1} SELECT q_id, exact FROM ex",
    "range_exact_2d": f"WITH {pts(8)}, {qs(200)} SELECT q_id, count(p.y) AS exact FROM q LEFT JOIN p ON p.x >= q.xlo AND p.x < q.xhi AND p.y >= q.ylo AND p.y < q.yhi GROUP BY q_id",
    "cells_1d": f"{H8}, {cells_sql()} SELECT ix::INTEGER AS ix, {r('lo', 'lo')}, {r('hi', 'hi')} FROM c WHERE hi IS NOT NULL",
    "cells_2d_axes": f"""WITH {pts(8)}, {hist2(8, 8)}, b AS (SELECT 'x' AS dim, xlo AS b FROM g UNION SELECT 'x', xhi FROM g UNION SELECT 'y', ylo FROM g UNION SELECT 'y', yhi FROM g),
        c AS (SELECT dim, row_number() OVER w - 1 AS ix, b AS lo, lead(b) OVER w AS hi FROM b WINDOW w AS (PARTITION BY dim ORDER BY b)) SELECT dim, ix::INTEGER AS ix, {r('lo', 'lo')}, {r('hi', 'hi')} FROM c WHERE hi IS NOT NULL""",
    "cell_values": CELLV,
    "cell_values_slabs": CELLV,
    "reshape_count_1d": f"{H8}, {lay(20)} SELECT h.syn_id, l.b_ix, {r(f'sum(h.v * ({OVER} / (h.hi - h.lo)))', 'v')} FROM h JOIN lay l ON {MEET} GROUP BY 1, 2",
    "reshape_count_2d": f"WITH {pts(8)}, {hist2(8, 8)}, {lay2(10)}, {MERGED2} SELECT ix, iy, {r('v', 'v')} FROM mg",
    "reshape_ratio": f"{H8}, {lay(20)} SELECT h.syn_id, l.b_ix, {r(f'sum(h.v * ({OVER} / (l.hi - l.lo)))', 'v')} FROM h JOIN lay l ON {MEET} GROUP BY 1, 2",
    "merge_uniform_1d": f"{H8}, {lay(24)}, {MERGED} SELECT b_ix, {r('lo', 'lo', 8)}, {r('hi', 'hi', 8)}, {r('v', 'v', 8)} FROM mg",
    "merge_uniform_2d": f"WITH {pts(20)}, {hist2(16, 16)}, {lay2(16)}, {MERGED2} SELECT ix, iy, {r('xlo', 'xlo', 8)}, {r('xhi', 'xhi', 8)}, {r('ylo', 'ylo', 8)}, {r('yhi', 'yhi', 8)}, {r('v', 'v', 8)} FROM mg",
    "merge_random_1d": f"{H8}, {_random_layout()}, {MERGED} SELECT b_ix, {r('lo', 'lo')}, {r('hi', 'hi')}, {r('v', 'v')} FROM mg",
    "merging_rate_cells": f"{H8}, n AS (SELECT count(*) - 1 AS cells FROM (SELECT lo FROM h UNION SELECT hi FROM h)) SELECT pct::INTEGER AS pct, cells, greatest(1, ceil(cells * pct / 100.0::DOUBLE))::BIGINT AS m FROM n CROSS JOIN (SELECT unnest({list(RATES)}) AS pct)",
    "geom_hist": f"WITH {GC} SELECT syn_id, ix, iy, {r('c', 'c')}, {r('o', 'o')}, {r('h', 'h')}, {r('v', 'v')} FROM g",
    "join_est_geom": f"WITH {geom('click', 16, 16, 'g1', 'b1')}, {geom('view', 16, 16, 'g2', 'b2')}, a AS (SELECT ix, iy, sum(c) AS c, sum(o) AS o, sum(h) AS h, sum(v) AS v FROM g1 GROUP BY 1, 2), b AS (SELECT ix, iy, sum(c) AS c, sum(o) AS o, sum(h) AS h, sum(v) AS v FROM g2 GROUP BY 1, 2) SELECT {r('sum(a.c * b.o + a.o * b.c + a.h * b.v + a.v * b.h) / 4', 'est', 2)} FROM a JOIN b USING (ix, iy)",
    "join_exact_boxes": f"WITH {rect('click', 'day', 'a')}, {rect('view', 'day', 'b')} SELECT count(*) AS exact FROM a JOIN b ON {BOXPAIRS}",
    "sketch_counters": sketch_sql("day") + " SELECT file_id AS syn_id, inst::INTEGER AS inst, word, counter::BIGINT AS counter FROM w",
    "sketch_merge": sketch_sql(8) + " SELECT inst::INTEGER AS inst, word, sum(counter)::BIGINT AS counter FROM w GROUP BY 1, 2",
    "sample_uniform": f"WITH {pts(8)}, {UNI} SELECT file_id, id, {r('y', 'y')}, prio, least(50, big_n) AS n, big_n, {r('big_n / least(50, big_n)', 'w')} FROM un WHERE rn <= 50",
    "sample_bernoulli": f"WITH {pts(8)} SELECT file_id, id, {r('y', 'y')}, {prio('id')} AS prio, 20.0::DOUBLE AS w FROM p WHERE {prio('id')} < {int(0.05 * 4294967296)}",
    "sample_stratified": f"WITH {LI}, {STRAT} SELECT file_id, l_returnflag, id, {r('y', 'y')}, least(40, big_n) AS n, big_n, {r('big_n / least(40, big_n)', 'w')} FROM st WHERE rn <= 40",
    "sample_merge": f"""WITH {pts(8)}, {UNI}, k AS (SELECT * FROM un WHERE rn <= 100), cap AS (SELECT min(top) AS cap FROM (SELECT file_id, max(prio) AS top, any_value(big_n) AS big_n FROM k GROUP BY 1) WHERE big_n > 100),
        s AS (SELECT * FROM k CROSS JOIN cap WHERE cap IS NULL OR prio <= cap ORDER BY prio, id LIMIT 200) SELECT file_id, id, {r('y', 'y')}, prio, {r('(SELECT count(*) FROM p) / (SELECT count(*) FROM s)', 'w')} FROM s""",
    "range_est_sample": f"""WITH {pts(8)}, {UNI}, k AS (SELECT *, least(100, big_n) AS n FROM un WHERE rn <= 100), {qs(200)},
        t AS (SELECT q_id, file_id, count(*) / any_value(n) AS f, any_value(n) AS n, any_value(big_n) AS big_n FROM k JOIN q ON y >= ylo AND y < yhi GROUP BY 1, 2),
        a AS (SELECT q_id, sum(big_n * f) AS est, 1.96 * sqrt(sum(big_n * big_n * (1 - n / big_n) * f * (1 - f) / greatest(n - 1, 1))) AS ci FROM t GROUP BY 1)
        SELECT q.q_id, {r('coalesce(est, 0.0)', 'est')}, {r('coalesce(ci, 0.0)', 'ci')} FROM q LEFT JOIN a USING (q_id)""",
    "groupby_est": f"WITH {LI}, {STRAT}, k AS (SELECT *, big_n / least(40, big_n) AS w FROM st WHERE rn <= 40) SELECT l_returnflag, {r('sum(w)', 'est_count', 2)}, {r('sum(w * y)', 'est_sum', 2)}, {r('sum(w * y) / sum(w)', 'est_avg', 2)}, {r('1.96 * sqrt(sum(w * (w - 1) * y * y))', 'ci_sum', 2)} FROM k GROUP BY 1",
    "equijoin_est": f"WITH a AS (SELECT l_orderkey AS id FROM lineitem WHERE {prio('l_orderkey')} < {int(0.1 * 4294967296)}), b AS (SELECT o_orderkey AS id FROM orders WHERE {prio('o_orderkey')} < {int(0.1 * 4294967296)}) SELECT {r('count(*) * 100.0::DOUBLE', 'est_independent', 2)}, {r('count(*) * 10.0::DOUBLE', 'est_correlated', 2)} FROM a JOIN b USING (id)",
    "equijoin_exact": "SELECT count(*) AS exact FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "join_est_sample": f"WITH {rect('click', 'day', 'a0')}, {rect('view', 'day', 'b0')}, a AS (SELECT * FROM a0 WHERE {prio('id')} < {int(0.5 * 4294967296)}), b AS (SELECT * FROM b0 WHERE {prio('id')} < {int(0.5 * 4294967296)}) SELECT count(*) * 4.0::DOUBLE AS est FROM a JOIN b ON {BOXPAIRS}",
    "wavelet_haar_level": f"{H8} SELECT a.syn_id, (a.ix // 2)::INTEGER AS ix, {r('(a.v + b.v) / sqrt(2)', 's')}, {r('(a.v - b.v) / sqrt(2)', 'd')} FROM h a JOIN h b ON a.syn_id = b.syn_id AND b.ix = a.ix + 1 WHERE a.ix % 2 = 0",
    "cluster_lloyd_step": lloyd(),
    "index_candidates": f"WITH {pts('day')}, e AS (SELECT file_id, min(x) AS a, max(x) AS b FROM p GROUP BY 1), {qs(100)} SELECT file_id, q_id FROM e JOIN q ON a < xhi AND xlo < b",
    "unmerged_search": f"""{H8}, {qs(200)}, e AS MATERIALIZED (SELECT syn_id, min(lo) AS a, max(hi) AS b FROM h GROUP BY 1), t AS (SELECT q_id, sum(h.v * (least(h.hi, q.yhi) - greatest(h.lo, q.ylo)) / (h.hi - h.lo)) AS est, count(DISTINCT h.syn_id) AS files FROM q JOIN h ON h.lo < q.yhi AND q.ylo < h.hi GROUP BY 1)
        SELECT q.q_id, {r('coalesce(est, 0.0)', 'est')}, coalesce(files, 0) AS files FROM q LEFT JOIN t USING (q_id)""".replace("e AS MATERIALIZED (SELECT syn_id, min(lo) AS a, max(hi) AS b FROM h GROUP BY 1), ", ""),
    "are_by_rate": by_rate(f"{r('are', 'are', 3)}, n_zero"),
    "abs_by_rate": by_rate(r("abs", "abs", 2)),
    "merge_error_hist": f"{H8}, {lay(24)}, {MERGED}, x AS (SELECT min(y) AS a, max(y) AS b FROM p), t AS (SELECT least(floor((y - a) / ((b - a) / 24)), 23)::INTEGER AS b_ix, count(*) AS n FROM p CROSS JOIN x GROUP BY 1) SELECT {r('avg(abs(v - coalesce(n, 0)))', 'abs')} FROM mg LEFT JOIN t USING (b_ix)",
    "overlap_skew_grid": " UNION ALL ".join(
        f"""SELECT '{name}' AS data, share, {r('avg(abs(v * share - exact) / greatest(exact, 1))', 'are')} FROM (SELECT file_id, share, any_value(v) AS v, count(*) FILTER (y <= CASE WHEN share = 1 THEN b ELSE a + (b - a) * share END) AS exact
        FROM (SELECT *, min(y) OVER w AS a, max(y) OVER w AS b, count(*) OVER w AS v FROM ({src}) WINDOW w AS (PARTITION BY file_id)) CROSS JOIN (SELECT range / 10.0::DOUBLE AS share FROM range(1, 11)) GROUP BY 1, 2) GROUP BY share"""
        for name, src in (("skewed", "SELECT CAST(event_id % 8 AS VARCHAR) AS file_id, value AS y FROM events"), ("even", "SELECT CAST(o_orderkey % 8 AS VARCHAR) AS file_id, o_totalprice AS y FROM orders"))
    ),
    "combine_by_parts": " UNION ALL ".join(f"(WITH {pts(n)}, {hist()} SELECT {n} AS parts, count(*) - 1 AS cells, ceil((count(*) - 1) * 0.1::DOUBLE)::BIGINT AS m FROM (SELECT lo FROM h UNION SELECT hi FROM h))" for n in (20, 50, 100)),
    # surround
    "scan_filter_project": "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS revenue FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_quantity BETWEEN 10 AND 20",
    "join_inner": "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1",
    "join_left": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1",
    "join_full": "SELECT coalesce(a.k, b.k) AS nationkey, customers, suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier GROUP BY 1) b ON a.k = b.k",
    "join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
    "join_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "join_theta": "SELECT CAST(floor(s_acctbal / 1000) + 1 AS INTEGER) AS class, count(*) AS n FROM supplier WHERE s_acctbal >= -1000 AND s_acctbal < 11000 GROUP BY 1",
    "join_interval_binned": f"WITH {rect('click', 'day', 'a')}, {rect('purchase', 'day', 'b')} SELECT a.id AS a_id, count(*) AS n FROM a JOIN b ON a.xlo < b.xhi AND b.xlo < a.xhi GROUP BY 1",
    "join_asof": f"WITH c AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'click' GROUP BY 1, 2) SELECT e.event_id, {r('c.value', 'last_click')} FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN c ON e.user_id = c.user_id AND e.ts >= c.ts",
    "lateral_top": "SELECT o_custkey, o_orderkey, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 2",
    "agg_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "agg_cube": "SELECT l_returnflag, l_linestatus, count(*) AS n, GROUPING_ID(l_returnflag, l_linestatus)::BIGINT AS gid FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "agg_gsets": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "agg_distinct": "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1",
    "agg_percentile": f"SELECT l_returnflag, {r('median(l_extendedprice)', 'med')}, {r('quantile_cont(l_extendedprice, 0.9)', 'p90')}, {r('stddev_samp(l_quantity)', 'sd')} FROM lineitem GROUP BY 1",
    "agg_filtered": "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, count(*) FILTER (event_type = 'click') AS clicks, round(sum(value) FILTER (event_type = 'purchase'), 4) AS bought FROM events GROUP BY 1",
    "agg_pivot": "SELECT user_id % 10 AS u, nullif(count(*) FILTER (event_type = 'click'), 0) AS click, nullif(count(*) FILTER (event_type = 'view'), 0) AS view, nullif(count(*) FILTER (event_type = 'purchase'), 0) AS purchase FROM events GROUP BY 1",
    "win_rank": "SELECT c_custkey, rank() OVER w AS rk, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)",
    "win_lag": f"SELECT event_id, {r('lag(value) OVER w', 'prev')}, {r('lead(value) OVER w', 'next')} FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "win_running": "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS 2 PRECEDING), 2) AS last3, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS nth FROM orders",
    "topk_global": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50",
    "topk_group": "SELECT l_returnflag, l_orderkey, l_linenumber, rn FROM (SELECT *, row_number() OVER (PARTITION BY l_returnflag ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber) AS rn FROM lineitem) WHERE rn <= 10",
    "set_union": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
    "set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "set_except": "SELECT n_nationkey AS k FROM nation EXCEPT SELECT s_nationkey FROM supplier",
    "json_props": "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1",
    "string_fns": "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, length(html) AS n, upper(substring(url, 1, 5)) AS scheme FROM pages",
    "date_fns": "SELECT year(o_orderdate) AS y, quarter(o_orderdate) AS q, count(*) AS n FROM orders GROUP BY 1, 2",
    "array_fns": f"SELECT vec_id, len(embedding) AS n, {r('list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))', 'sq', 3)}, {r('list_max(embedding)::DOUBLE', 'top', 3)} FROM embeddings",
    "stream_tumbling": "SELECT time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n, round(sum(value), 3) AS total FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') - k * INTERVAL '6 hours' AS start, event_type, count(*) AS n, round(sum(value), 3) AS total FROM events CROSS JOIN (SELECT range AS k FROM range(4)) GROUP BY 1, 2",
    "stream_session": """WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS new FROM events), b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM a)
        SELECT user_id, min(ts) AS start, count(*) AS n FROM b GROUP BY user_id, s""",
    "stream_synopses": "SELECT i.range::INTEGER AS ix, count(value) AS v FROM range(25) i LEFT JOIN events ON greatest(0, least(floor(value / 20.0::DOUBLE), 24)) = i.range GROUP BY 1",
    "sql_surface": f"{H8}, {lay(24)}, {MERGED} SELECT round(sum(v * (least(hi, 80.0::DOUBLE) - greatest(lo, 20.0::DOUBLE)) / (hi - lo)), 4) AS est, count(*) AS buckets FROM mg WHERE lo < 80 AND hi > 20",
}
SQL["range_answer_sat"] = SQL["range_answer_2d"]
SQL["cells_slabs"] = SQL["cells_1d"]
SQL |= {
    "stream_distinct": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1",
    "stream_static_join": f"{H8}, {lay(24)}, m AS (SELECT max(hi) AS top FROM lay) SELECT b_ix, count(*) AS n FROM events JOIN lay ON value >= lo AND value < hi OR hi = (SELECT top FROM m) AND value = hi GROUP BY 1",
    "source_formats": f"{H8} SELECT kind, count(*) AS rows, sum(v)::BIGINT AS total FROM h CROSS JOIN (SELECT unnest(['parquet', 'orc', 'csv', 'json']) AS kind) GROUP BY 1",
    "file_paths": "SELECT 'orders.parquet' AS file, count(*) AS n FROM orders",
}


# --- layouts by recursion, and what follows from them -------------------------------------------------------------------


def renamed(sql: str, suffix: str) -> str:
    """The same common table expressions under names of their own, to have two layouts in one statement."""
    import re

    return re.sub(r"\b(h|ed|dn|ce|sk|src|rg|met|cost|st|now|kept|lay)\b(?!\()", lambda m: m[1] + suffix, sql)


def margin(dim: str) -> str:
    return f"h{dim} AS (SELECT syn_id, i{dim} AS ix, {dim}lo AS lo, {dim}hi AS hi, sum(v) AS v FROM g GROUP BY 1, 2, 3, 4)"


GRID_DRIVEN = f"WITH RECURSIVE {pts(8)}, {hist2(16, 16)}, {margin('x')}, {margin('y')}, {renamed(data_driven(12), 'x')}, {renamed(data_driven(12), 'y')}, xl AS (SELECT * FROM layx), yl AS (SELECT * FROM layy), {MERGED2}"
HITS = "least(m.xhi, q.xhi) - greatest(m.xlo, q.xlo)", "least(m.yhi, q.yhi) - greatest(m.ylo, q.ylo)"
QUALITY1 = f"""{H8}, {lay(24)}, {MERGED}, {qs(200)}, {skew("(SELECT 1 AS k, v / (hi - lo) AS d FROM mg)", key='k')}, sh AS (SELECT 1.0::DOUBLE / (spread / (med + 0.01::DOUBLE) + 0.01::DOUBLE) + 1 AS shape FROM sk),
        m AS (SELECT q_id, {QOVER} AS o, {QOVER} / (l.hi - l.lo) AS rho, l.v, shape FROM q JOIN mg l ON l.lo < q.yhi AND q.ylo < l.hi CROSS JOIN sh),
        a AS (SELECT q_id, sum(v * rho) AS est, sum(o * ({err('rho', 'shape')})) / sum(o) AS err FROM m GROUP BY q_id), f AS (SELECT q.q_id, coalesce(est, 0.0) AS est, coalesce(err, 0.0) AS err FROM q LEFT JOIN a USING (q_id))"""


def tree_sql() -> str:
    """Two groups of files by a hash of their name, each merged on a uniform layout of its own; then both."""
    group = "(SELECT * FROM h WHERE ('0x' || substr(md5(syn_id), 1, 8))::UBIGINT % 2 = {k})"
    merged = MERGED.removeprefix("mg AS ")
    parts = [f"{lay(24, group.format(k=k), name)}, mg{k} AS {merged.replace('LEFT JOIN h ON', f'LEFT JOIN {group.format(k=k)} h ON').replace('FROM lay l', f'FROM {name} l')}" for k, name in enumerate(("la", "lb"))]
    both = "t AS (SELECT 'a' AS syn_id, lo, hi, v FROM mg0 UNION ALL SELECT 'b', lo, hi, v FROM mg1)"
    return f"{H8}, {', '.join(parts)}, {both}, {lay(24, 't')}, {MERGED.replace('LEFT JOIN h ON', 'LEFT JOIN t h ON')} SELECT b_ix, {r('lo', 'lo', 8)}, {r('hi', 'hi', 8)}, {r('v', 'v', 8)} FROM mg"


def lloyd_rounds(k: int, rounds: int) -> str:
    """The k heaviest cells as seeds, then rounds of nearest centre and weighted mean; a centre without points stays."""
    out = [f"c0 AS (SELECT row_number() OVER (ORDER BY v DESC, x, y) - 1 AS c, x AS cx, y AS cy FROM t QUALIFY c < {k})"]
    near = "SELECT c.c, t.x, t.y, t.v, row_number() OVER (PARTITION BY syn_id, ix, iy ORDER BY pow(x - cx, 2) + pow(y - cy, 2), c.c) AS rn FROM t CROSS JOIN c{j} c"
    for j in range(rounds):
        out.append(f"s{j} AS (SELECT c, sum(v * x) / sum(v) AS x, sum(v * y) / sum(v) AS y FROM ({near.format(j=j)}) WHERE rn = 1 GROUP BY c), c{j + 1} AS (SELECT c0.c, coalesce(s.x, c0.cx) AS cx, coalesce(s.y, c0.cy) AS cy FROM c{j} c0 LEFT JOIN s{j} s USING (c))")
    return f"WITH {pts(4)}, {hist2(12, 12)}, t AS (SELECT syn_id, ix, iy, (xlo + xhi) / 2 AS x, (ylo + yhi) / 2 AS y, v FROM g), {', '.join(out)} SELECT c::INTEGER AS c, {r('sum(v * x) / sum(v)', 'x', 3)}, {r('sum(v * y) / sum(v)', 'y', 3)}, sum(v)::BIGINT AS w FROM ({near.format(j=rounds)}) WHERE rn = 1 GROUP BY c"


def haar_basis(c: str, at_: str, n: int) -> str:
    """Value at a place of the orthonormal Haar function c on n places."""
    j = f"floor(log2({c}))::INTEGER"
    width = f"({n} / pow(2, {j}))"
    inside = f"({at_} - ({c} - pow(2, {j})) * {width})"
    return f"CASE WHEN {c} = 0 THEN 1 / sqrt({n}::DOUBLE) WHEN {inside} < 0 OR {inside} >= {width} THEN 0.0 WHEN {inside} < {width} / 2 THEN sqrt(pow(2, {j}) / {n}) ELSE -sqrt(pow(2, {j}) / {n}) END"


def haar2(n: int) -> str:
    """w(syn_id, cx, cy, coef, rn) from g(syn_id, ix, iy, v): products of basis functions, in order of size."""
    return f"""hb AS (SELECT c.range AS c, p.range AS p, {haar_basis('c.range', 'p.range', n)} AS f FROM range({n}) c, range({n}) p),
        w0 AS (SELECT syn_id, bx.c AS cx, byy.c AS cy, sum(v * bx.f * byy.f) AS coef FROM g JOIN hb bx ON bx.p = ix JOIN hb byy ON byy.p = iy GROUP BY 1, 2, 3),
        w AS (SELECT *, row_number() OVER (PARTITION BY syn_id ORDER BY round(abs(coef), 9) DESC, cx, cy) AS rn FROM w0 WHERE abs(coef) > 1e-12)"""


def regrid_sql() -> str:
    cw, ch, tw, th = 740.0 / 8, 540.0 / 8, 740.0 / 5, 540.0 / 6
    ow = f"(least((ix + 1) * {cw!r}::DOUBLE, (jx + 1) * {tw!r}::DOUBLE) - greatest(ix * {cw!r}::DOUBLE, jx * {tw!r}::DOUBLE))"
    oh = f"(least((iy + 1) * {ch!r}::DOUBLE, (jy + 1) * {th!r}::DOUBLE) - greatest(iy * {ch!r}::DOUBLE, jy * {th!r}::DOUBLE))"
    return f"""WITH {GC}, m AS (SELECT ix, iy, sum(c) AS c, sum(o) AS o, sum(h) AS h, sum(v) AS v FROM g GROUP BY 1, 2),
        t AS (SELECT m.*, jx.range::INTEGER AS jx, jy.range::INTEGER AS jy FROM m, range(5) jx, range(6) jy)
        SELECT jx AS ix, jy AS iy, {r(f'sum(c * {ow} * {oh}) / {cw * ch!r}', 'c')}, {r(f'sum(o * {ow} * {oh}) / {tw * th!r}', 'o')}, {r(f'sum(h * {oh} / {ch!r} * {ow} / {tw!r})', 'h')}, {r(f'sum(v * {ow} / {cw!r} * {oh} / {th!r})', 'v')}
        FROM t WHERE {ow} > 1e-9 AND {oh} > 1e-9 GROUP BY 1, 2"""


def layout_error(name: str, lay_sql: str) -> str:
    w = "(least(c.hi, l.hi) - greatest(c.lo, l.lo))"
    return f"""(WITH RECURSIVE {pts('type')}, {hist(12)}, {lay_sql}, {cells_sql()}, s AS (SELECT c.lo, c.hi, coalesce(sum(h.v / (h.hi - h.lo)), 0.0) AS d FROM c LEFT JOIN h ON h.lo < c.hi AND c.lo < h.hi WHERE c.hi IS NOT NULL GROUP BY 1, 2),
        se AS (SELECT l.b_ix, sum({w} * d * d) - pow(sum({w} * d), 2) / sum({w}) AS sse FROM s c JOIN lay l ON c.lo < l.hi AND l.lo < c.hi GROUP BY 1) SELECT '{name}' AS layout, {r('sum(sse)', 'sse', 2)} FROM se)"""


SQL |= {name: layout_sql(data_driven(24, *args)) for name, args in {
    "combine_data_driven": (), "combine_align_only": (1.0,), "combine_density_only": (0.0,), "combine_25": (0.25,), "combine_75": (0.75,), "combine_source_overlap": (0.5, "source"), "combine_scaled_density": (0.5, "target", "max"),
}.items()}
SQL |= {
    "combine_voptimal": layout_sql(voptimal()),
    "combine_query_driven": layout_sql(query_driven(), ", " + qs(430)),
    "combine_incremental": tree_sql(),
    "combine_grid": f"{GRID_DRIVEN} SELECT ix, iy, {r('xlo', 'xlo')}, {r('xhi', 'xhi')}, {r('ylo', 'ylo')}, {r('yhi', 'yhi')}, {r('v', 'v')} FROM mg",
    "range_quality_2d": f"""{GRID_DRIVEN}, {qs(100)}, {skew("(SELECT 1 AS k, v / ((xhi - xlo) * (yhi - ylo)) AS d FROM mg)", key='k')}, sh AS (SELECT 1.0::DOUBLE / (spread / (med + 0.01::DOUBLE) + 0.01::DOUBLE) + 1 AS shape FROM sk),
        t AS (SELECT q_id, ({HITS[0]}) * ({HITS[1]}) AS o, (({HITS[0]}) / (m.xhi - m.xlo)) * (({HITS[1]}) / (m.yhi - m.ylo)) AS rho, m.v, shape FROM q JOIN mg m ON m.xlo < q.xhi AND q.xlo < m.xhi AND m.ylo < q.yhi AND q.ylo < m.yhi CROSS JOIN sh),
        a AS (SELECT q_id, sum(v * rho) AS est, sum(o * ({err('rho', 'shape')})) / sum(o) AS err FROM t GROUP BY q_id) SELECT q.q_id, {r('coalesce(est, 0.0)', 'est')}, {r('coalesce(err, 0.0)', 'err')} FROM q LEFT JOIN a USING (q_id)""",
    "calibration_deciles": f"""{QUALITY1}, {EXACT1}, n AS (SELECT ntile(10) OVER (ORDER BY round(err, 6), q_id) AS decile, round(err, 6) AS err, abs(est - exact) / greatest(exact, 1) AS obs FROM f JOIN ex USING (q_id))
        SELECT decile::INTEGER AS decile, count(*) AS n, {r('avg(err)', 'predicted', 3)}, {r('avg(obs)', 'observed', 3)} FROM n GROUP BY 1""",
    "objective_parts": f"""{H8}, {lay(24)}, {skew(D1)}, src AS (SELECT lo, hi, v / (hi - lo) AS d, 1.0::DOUBLE / (spread / (med + 0.01::DOUBLE) + 0.01::DOUBLE) + 1 AS shape FROM h JOIN sk USING (syn_id)),
        met AS (SELECT b_ix, d, (least(s.hi, l.hi) - greatest(s.lo, l.lo)) / (l.hi - l.lo) AS rho, shape, row_number() OVER (PARTITION BY b_ix ORDER BY d) AS k, count(*) OVER (PARTITION BY b_ix) AS c FROM lay l JOIN src s ON s.lo < l.hi AND l.lo < s.hi),
        f AS (SELECT sum({err('rho', 'shape')}) AS x, sum(d * (2 * k - c - 1)) AS y FROM met) SELECT {r('x', 'x', 3)}, {r('y', 'y', 3)}, {r('0.5 * x + 0.5 * y', 'objective', 3)} FROM f""",
    "geom_regrid": regrid_sql(),
    "cluster_lloyd": lloyd_rounds(4, 5),
    "wavelet_build": f"WITH {pts(4)}, {hist2(16, 16)}, {haar2(16)} SELECT syn_id, cx::INTEGER AS cx, cy::INTEGER AS cy, {r('coef', 'coef')} FROM w WHERE rn <= 32",
    "wavelet_merge": f"""WITH {pts(4)}, g AS (SELECT file_id AS syn_id, greatest(0, least(floor(y / 31.25::DOUBLE), 15))::INTEGER AS ix, count(*) AS v FROM p GROUP BY 1, 2), hb AS (SELECT c.range AS c, p.range AS p, {haar_basis('c.range', 'p.range', 16)} AS f FROM range(16) c, range(16) p),
        w AS (SELECT c, sum(v * f) AS coef FROM g JOIN hb ON hb.p = ix GROUP BY 1) SELECT c::INTEGER AS cx, 0 AS cy, {r('coef', 'coef')} FROM w WHERE abs(coef) > 1e-12 ORDER BY round(abs(coef), 9) DESC, c LIMIT 12""",
    "density_led_layout": layout_error("density_only", data_driven(4, 0.0)) + " UNION ALL " + layout_error("uniform", lay(4)),
    "space_by_type": " UNION ALL ".join(f"(WITH {ctes} SELECT '{kind}' AS kind, count(*) AS rows, count(*) * {8 * per} AS bytes FROM {src})" for kind, ctes, src, per in (
        ("count_2d", f"{pts(8)}, {hist2(16, 16)}", "g", 1), ("count_1d", f"{pts(8)}, {hist()}", "h", 1), ("geometric", GC, "g", 4),
        ("sketch", rect("click"), "(SELECT DISTINCT file_id FROM bx) CROSS JOIN range(32)", 1), ("sample", f"{pts(8)}, {UNI}", "un WHERE rn <= 50", 2),
    )),
}


def grid_baselines(panel: bool = False) -> str:
    """Uniform and random layouts of both axes at twelve rates, their merged grids, and the answers of 200 queries; the files' own cells for the unmerged search."""
    axes = []
    for d in "xy":
        axes.append(f"""n{d} AS (SELECT count(*) - 1 AS n, min(b) AS a, max(b) AS z FROM (SELECT {d}lo AS b FROM g UNION SELECT {d}hi FROM g)),
        m{d} AS (SELECT kind, seed, pct, greatest(1, ceil(n * pct / 100.0::DOUBLE - 1e-9::DOUBLE))::INTEGER AS m, a, z FROM n{d} CROSS JOIN runs CROSS JOIN (SELECT unnest({list(RATES)}) AS pct)),
        k{d} AS (SELECT kind, seed, pct, z, CASE WHEN kind = 'uniform' THEN a + k * ((z - a) / m) ELSE a + (z - a) * u END AS c FROM m{d} JOIN lcg ON k < m AND (lcg.seed = m{d}.seed) WHERE k > 0
              UNION ALL SELECT kind, seed, pct, z, a FROM m{d}),
        {d}l AS (SELECT kind, seed, pct, row_number() OVER w - 1 AS b_ix, c AS lo, coalesce(lead(c) OVER w, z) AS hi FROM k{d} WINDOW w AS (PARTITION BY kind, seed, pct ORDER BY c))""".replace("SELECT kind, seed, pct, z, CASE", f"SELECT m{d}.kind, m{d}.seed, m{d}.pct, z, CASE"))
    share = lambda d: f"((least(g.{d}hi, {d}l.hi) - greatest(g.{d}lo, {d}l.lo)) / (g.{d}hi - g.{d}lo))"
    hit = lambda d, t: f"((least({t}.hi, q.{d}hi) - greatest({t}.lo, q.{d}lo)) / ({t}.hi - {t}.lo))"
    own = lambda d: f"((least(g.{d}hi, q.{d}hi) - greatest(g.{d}lo, q.{d}lo)) / (g.{d}hi - g.{d}lo))"
    same_run = "USING (kind, seed, pct)"
    runs = "runs AS (SELECT 'uniform' AS kind, 0 AS seed" + (")" if panel else " UNION ALL SELECT 'random', range::INTEGER FROM range(10))")
    gap = "gap AS (SELECT q_id, kind, seed, pct, coalesce(est, 0.0) AS est, exact FROM ex CROSS JOIN (SELECT DISTINCT kind, seed, pct FROM mx) LEFT JOIN ans USING (q_id, kind, seed, pct))"
    err_ = "avg(abs(est - exact) / greatest(exact, 1)) AS are, avg(abs(est - exact)) AS abs, count(*) FILTER (exact = 0) AS n_zero"
    cte = f"""WITH RECURSIVE {pts(8)}, {hist2(12, 12)}, {qs(200)}, {runs},
        lcg AS (SELECT range::INTEGER AS seed, 0 AS k, ((range * 7919 + 12345) % 2147483647)::BIGINT AS s, 0.0::DOUBLE AS u FROM range(10)
                UNION ALL SELECT seed, k + 1, (s * 48271 + 11) % 2147483647, ((s * 48271 + 11) % 2147483647) / 2147483647.0::DOUBLE FROM lcg WHERE k < 400),
        {', '.join(axes)},
        mg AS (SELECT xl.kind, xl.seed, xl.pct, xl.b_ix AS ix, yl.b_ix AS iy, sum(g.v * {share('x')} * {share('y')}) AS v FROM g JOIN xl ON g.xlo < xl.hi AND xl.lo < g.xhi JOIN yl ON g.ylo < yl.hi AND yl.lo < g.yhi AND xl.kind = yl.kind AND xl.seed = yl.seed AND xl.pct = yl.pct GROUP BY 1, 2, 3, 4, 5),
        hx AS (SELECT q_id, kind, seed, pct, b_ix AS ix, {hit('x', 't')} AS sx FROM q JOIN xl t ON t.lo < q.xhi AND q.xlo < t.hi), hy AS (SELECT q_id, kind, seed, pct, b_ix AS iy, {hit('y', 't')} AS sy FROM q JOIN yl t ON t.lo < q.yhi AND q.ylo < t.hi),
        ans AS (SELECT q_id, kind, seed, pct, sum(v * sx * sy) AS est FROM mg JOIN hx USING (kind, seed, pct, ix) JOIN hy USING (q_id, kind, seed, pct, iy) GROUP BY 1, 2, 3, 4),
        ex AS (SELECT q_id, count(p.y) AS exact FROM q LEFT JOIN p ON p.x >= q.xlo AND p.x < q.xhi AND p.y >= q.ylo AND p.y < q.yhi GROUP BY 1), {gap},
        acc AS (SELECT kind, seed, pct, {err_} FROM gap GROUP BY 1, 2, 3), sz AS (SELECT kind, seed, pct, mx.m AS mx, my.m AS my FROM mx JOIN my {same_run})"""
    cols = f"{r('avg(are)', 'are', 3)}, {r('avg(abs)', 'abs', 3)}, max(n_zero) AS n_zero"
    if panel:
        place = lambda c, d: f"greatest(0, least((SELECT count(*) FROM {d}l l WHERE l.kind = sz.kind AND l.seed = sz.seed AND l.pct = sz.pct AND l.lo <= {c}) - 1, m{d} - 1))"
        return f"""{cte}, pl AS (SELECT kind, seed, pct, {place('p.x', 'x')} AS ix, {place('p.y', 'y')} AS iy FROM sz CROSS JOIN p), cnt AS (SELECT kind, seed, pct, ix, iy, count(*) AS exact FROM pl GROUP BY 1, 2, 3, 4, 5),
        rc AS (SELECT kind, seed, pct, sum(abs(coalesce(v, 0.0) - coalesce(exact, 0))) AS gap FROM mg FULL JOIN cnt USING (kind, seed, pct, ix, iy) GROUP BY 1, 2, 3)
        SELECT kind AS strategy, pct::INTEGER AS pct, max(mx)::INTEGER AS mx, max(my)::INTEGER AS my, {cols}, {r('avg(gap / (mx * my))', 'hist_abs', 3)} FROM acc JOIN sz {same_run} JOIN rc {same_run} GROUP BY 1, 2"""
    return f"""{cte}, un AS (SELECT q_id, sum(g.v * {own('x')} * {own('y')}) AS est FROM q JOIN g ON g.xlo < q.xhi AND q.xlo < g.xhi AND g.ylo < q.yhi AND q.ylo < g.yhi GROUP BY 1)
        SELECT kind AS strategy, pct::INTEGER AS pct, max(mx)::INTEGER AS mx, max(my)::INTEGER AS my, {cols} FROM acc JOIN sz {same_run} GROUP BY 1, 2
        UNION ALL SELECT 'unmerged', 100, any_value(nx.n)::INTEGER, any_value(ny.n)::INTEGER, {r('avg(abs(coalesce(est, 0.0) - exact) / greatest(exact, 1))', 'are', 3)}, {r('avg(abs(coalesce(est, 0.0) - exact))', 'abs', 3)}, count(*) FILTER (exact = 0) FROM ex LEFT JOIN un USING (q_id) CROSS JOIN nx CROSS JOIN ny"""


SQL |= {"accuracy_grid_baselines": grid_baselines(), "accuracy_grid_uniform_panel": grid_baselines(True)}


def regions_sql(kind: str, res: int, n: str, regions: int = 5) -> str:
    """rg{n}(region, ix, iy, xlo, xhi, c, o, h, v): regions from the recursive layout of the files' ranges, then the sources' cells cut to the regions' columns."""
    cw = 740.0 / res
    ow = f"(least((m.ix + 1) * {cw!r}::DOUBLE, t.xhi) - greatest(m.ix * {cw!r}::DOUBLE, t.xlo))"
    files = renamed(f"h AS (SELECT file_id AS syn_id, 0 AS ix, min(xlo) AS lo, max(xhi) AS hi, count(*) AS v FROM b{n} GROUP BY 1), {data_driven(regions)}", n).replace(f"b{n}{n}", f"b{n}")
    return f"""{geom(kind, res, res, f'g{n}', f'b{n}')}, {files},
        sh{n} AS (SELECT l.b_ix, any_value(l.lo) AS lo, any_value(l.hi) AS hi, coalesce(sum(f.v * (least(f.hi, l.hi) - greatest(f.lo, l.lo)) / (f.hi - f.lo)), 0.0) AS share FROM lay{n} l LEFT JOIN h{n} f ON f.lo < l.hi AND l.lo < f.hi GROUP BY 1),
        wd{n} AS (SELECT b_ix, lo, hi, greatest(1, round({res} * share / (SELECT sum(share) FROM sh{n})))::INTEGER AS n FROM sh{n}),
        t{n} AS (SELECT b_ix AS region, k AS ix, lo + k * ((hi - lo) / n) AS xlo, lo + (k + 1) * ((hi - lo) / n) AS xhi FROM (SELECT *, unnest(range(n)) AS k FROM wd{n})),
        m{n} AS (SELECT ix, iy, sum(c) AS c, sum(o) AS o, sum(h) AS h, sum(v) AS v FROM g{n} GROUP BY 1, 2),
        rg_{n} AS (SELECT region, t.ix, iy, xlo, xhi, sum(c * {ow} / {cw!r}) AS c, sum(o * {ow} / (xhi - xlo)) AS o, sum(h * {ow} / (xhi - xlo)) AS h, sum(v * {ow} / {cw!r}) AS v
              FROM m{n} m JOIN t{n} t ON m.ix * {cw!r}::DOUBLE < t.xhi AND t.xlo < (m.ix + 1) * {cw!r}::DOUBLE GROUP BY 1, 2, 3, 4, 5)"""


PIECE = "(least(a.xhi, b.xhi) - greatest(a.xlo, b.xlo))"
PAIR = f"(a.c * {PIECE} / (a.xhi - a.xlo) * b.o + a.o * b.c * {PIECE} / (b.xhi - b.xlo) + a.h * b.v * {PIECE} / (b.xhi - b.xlo) + a.v * {PIECE} / (a.xhi - a.xlo) * b.h) / 4"


def join_regions(res: int) -> str:
    return f"WITH RECURSIVE {regions_sql('click', res, '1')}, {regions_sql('view', res, '2')}"


def rebuilt() -> str:
    """Answers of one uniform grid over all files of the rounds so far."""
    at_ = lambda c, top: f"greatest(0, least(floor({c} / ({top}::DOUBLE / 16)), 15))::INTEGER"
    over = lambda d, k, top: f"greatest(0.0::DOUBLE, least(({k} + 1) * ({top}::DOUBLE / 16), q.{d}hi) - greatest({k} * ({top}::DOUBLE / 16), q.{d}lo)) / ({top}::DOUBLE / 16)"
    return f"""WITH {pts('day')}, d AS (SELECT file_id, row_number() OVER (ORDER BY file_id) - 1 AS n FROM (SELECT DISTINCT file_id FROM p)), rd AS (SELECT file_id, n // CAST(ceil((SELECT count(*) FROM d) / 3.0) AS BIGINT) AS round FROM d),
        c AS (SELECT round, {at_('x', 720.0)} AS ix, {at_('y', 500.0)} AS iy, count(*) AS v FROM p JOIN rd USING (file_id) GROUP BY 1, 2, 3), {qs(200)},
        s AS (SELECT r.range AS round, sum(v * {over('x', 'ix', 720.0)} * {over('y', 'iy', 500.0)}) AS total FROM range(3) r JOIN c ON c.round <= r.range CROSS JOIN q GROUP BY 1)
        SELECT engine, round::INTEGER AS round, 200 AS answers, round(total, 2) AS total FROM s CROSS JOIN (SELECT unnest(['lazy', 'eager']) AS engine)"""


def loading_sql(n: int) -> str:
    return f"(WITH {LINES.replace('% 20', f'% {n}')}, {hist2(16, 16)} SELECT {n} AS files, count(*) AS cells FROM g)"


SQL |= {
    "geom_combine": f"WITH RECURSIVE {regions_sql('click', 8, '1')} SELECT region, ix::INTEGER AS ix, iy, {r('xlo', 'xlo')}, {r('xhi', 'xhi')}, {r('c', 'c')}, {r('o', 'o')}, {r('h', 'h')}, {r('v', 'v')} FROM rg_1",
    "join_est_geom_regions": f"{join_regions(16)} SELECT a.region AS region_a, b.region AS region_b, {r(f'sum({PAIR})', 'est', 2)} FROM rg_1 a JOIN rg_2 b ON a.iy = b.iy AND a.xlo < b.xhi AND b.xlo < a.xhi GROUP BY 1, 2",
    "join_sizes_packed": " UNION ALL ".join(f"({join_regions(res)}, x AS (SELECT count(*) AS exact FROM (SELECT * FROM b1) a JOIN b2 b ON {BOXPAIRS}) SELECT {res} AS res, 25 AS pairs, round(sum({PAIR}), 2) AS est, (SELECT exact FROM x) AS exact FROM rg_1 a JOIN rg_2 b ON a.iy = b.iy AND a.xlo < b.xhi AND b.xlo < a.xhi)" for res in (8, 16)),
    "mixed_rebuilt": rebuilt(),
    "loading_cells": " UNION ALL ".join(loading_sql(n) for n in (20, 50, 100)),
}


def motivation(name: str, lay_sql: str) -> str:
    return f"(WITH RECURSIVE {pts(6)}, {hist(3)}, {lay_sql}, {MERGED} SELECT '{name}' AS layout, b_ix, {r('lo', 'lo')}, {r('hi', 'hi')}, {r('v', 'v')} FROM mg)"


SQL |= {
    "sql_join": SQL["join_est_geom"],
    "sql_groupby": SQL["groupby_est"],
    "sql_cluster": SQL["cluster_lloyd"],
    "ingest_one_pass": " UNION ALL ".join(f"(WITH {ctes} SELECT '{kind}' AS kind, count(*) AS rows, {total}::BIGINT AS total FROM {src})" for kind, ctes, src, total in (
        ("count_x", f"{pts(8).replace('value AS y', '0 AS unused').replace(' AS x', ' AS y')}, {hist()}", "h", "sum(v)"), ("count_y", f"{pts(8)}, {hist()}", "h", "sum(v)"), ("count_2d", f"{pts(8)}, {hist2(16, 16)}", "g", "sum(v)"),
        ("sample", f"{pts(8)}, {UNI}", "un WHERE rn <= 50", "round(sum(big_n / least(50, big_n)))"),
    )),
    "motivation_layouts": " UNION ALL ".join(motivation(name, sql) for name, sql in (("density_only", data_driven(4, 0.0)), ("align_only", data_driven(4, 1.0)), ("data_driven", data_driven(4)), ("uniform", lay(4)))),
}
