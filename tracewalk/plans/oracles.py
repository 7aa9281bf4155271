"""DuckDB statements for the workloads, written for the plain tables and without the factored forms where that is possible."""

from __future__ import annotations

C = 0.2
W2 = C * (1 - C) ** 2
QUARTER_HOUR, DAY = 900_000_000, 86_400_000_000


def event_cells(micros: int) -> str:
    return f"SELECT CAST(floor(epoch_us(ts) / {micros}) AS BIGINT) AS cycle, CAST(user_id % 7 AS VARCHAR) AS lun, CAST(user_id AS BIGINT) AS extent, event_type AS pattern, CAST(count(*) AS DOUBLE) AS cnt FROM events GROUP BY ALL"


LINE_CELLS = "SELECT CAST(year(l_shipdate) * 12 + month(l_shipdate) - 1 AS BIGINT) AS cycle, CAST(s_nationkey AS VARCHAR) AS lun, CAST(l_suppkey AS BIGINT) AS extent, (CASE WHEN l_linenumber <= 2 THEN 'R' ELSE 'S' END) || (CASE WHEN l_linestatus = 'F' THEN 'R' ELSE 'W' END) AS pattern, CAST(sum(l_quantity) AS DOUBLE) AS cnt FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL"
ORDER_CELLS = "SELECT CAST(year(o_orderdate) * 4 + quarter(o_orderdate) - 1 AS BIGINT) AS cycle, CAST(c_nationkey AS VARCHAR) AS lun, CAST(list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) - 1 AS BIGINT) AS extent, o_orderpriority AS pattern, CAST(count(*) AS DOUBLE) AS cnt FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL"
LINE, ORDER = ("RR", "RW", "SR", "SW"), ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
EVENT = ("click", "error", "purchase", "signup", "view")
TRACES = {"events": (event_cells(DAY), EVENT), "lineitem": (LINE_CELLS, LINE), "orders": (ORDER_CELLS, ORDER)}


def stacked(parts: dict[str, str], name: str = "trace") -> str:
    return " UNION ALL ".join(f"(SELECT '{k}' AS {name}, x.* FROM ({q}) x)" for k, q in parts.items())


def each(make, names=("events", "lineitem", "orders")) -> str:
    return stacked({k: make(*TRACES[k]) for k in names})


def summary(cells: str, _) -> str:
    return f"SELECT count(*) AS cells, count(DISTINCT cycle) AS cycles, count(DISTINCT (lun, extent)) AS extents, round(sum(cnt), 6) AS total FROM ({cells})"


def groups(cells: str, _) -> str:
    return f"WITH c AS ({cells}), e AS (SELECT min(cycle) AS a, max(cycle) AS b FROM c) SELECT CAST(floor((cycle - a) * 20 / (b - a + 1)) AS BIGINT) AS grp, pattern, round(sum(cnt), 6) AS cnt FROM c, e GROUP BY ALL"


def shared_patterns(cells: str, _) -> str:
    return f"""WITH c AS ({cells}), p AS (SELECT a.cycle, a.lun AS ul, a.extent AS ue, b.lun AS vl, b.extent AS ve, count(*) AS n_shared
        FROM c a JOIN c b ON a.cycle = b.cycle AND a.pattern = b.pattern AND (a.lun < b.lun OR (a.lun = b.lun AND a.extent < b.extent)) GROUP BY ALL)
        SELECT cycle, n_shared, count(*) AS pairs FROM p GROUP BY ALL"""


def wide(cells: str, patterns: tuple[str, ...]) -> str:
    columns = ", ".join(f"sum(CASE WHEN pattern = '{p}' THEN cnt ELSE 0 END) AS w{i}" for i, p in enumerate(patterns))
    return f"SELECT cycle, lun, extent, {columns} FROM ({cells}) GROUP BY cycle, lun, extent"


def steps(cells: str, patterns: tuple[str, ...], alpha: str | None = None) -> str:
    """CTEs w, d, s (with s_i and a_i) and b (pattern to pattern) of every cycle; alpha: a CTE body with cycle, al0, al1, ..."""
    m = range(len(patterns))
    al = alpha or f"SELECT DISTINCT cycle, {', '.join(f'1.0::DOUBLE AS al{i}' for i in m)} FROM w"
    d = " + ".join(f"al{i} * w{i}" for i in m)
    return f"""w AS ({wide(cells, patterns)}), al AS ({al}),
        e AS (SELECT cycle, {', '.join(f'sum(w{i}) AS e{i}' for i in m)} FROM w GROUP BY cycle),
        s AS (SELECT w.*, {', '.join(f'al{i} * w{i} / ({d}) AS s{i}' for i in m)}, {', '.join(f'CASE WHEN e{i} > 0 THEN w{i} / e{i} ELSE 0 END AS a{i}' for i in m)}
              FROM w JOIN e USING (cycle) JOIN al USING (cycle)),
        b AS (SELECT cycle, {', '.join(f'sum(a{i} * s{j}) AS b{i}_{j}' for i in m for j in m)} FROM s GROUP BY cycle)"""


def left(m: int, l: int) -> str:
    """Left factors l_j for walks of up to 2 or 4 steps, from s and b."""
    out = []
    for j in range(m):
        term = f"s{j}"
        if l >= 4:
            term += f" + {(1 - C) ** 2} * (" + " + ".join(f"s{i} * b{i}_{j}" for i in range(m)) + ")"
        out.append(f"{W2} * ({term}) AS l{j}")
    return ", ".join(out)


def factors(cells: str, patterns: tuple[str, ...], l: int) -> str:
    m = len(patterns)
    return steps(cells, patterns) + f", f AS (SELECT s.*, {left(m, l)} FROM s JOIN b USING (cycle))"


def score(m: int, u: str = "u", v: str = "v") -> str:
    return " + ".join(f"{u}.l{j} * {v}.a{j}" for j in range(m))


def walk_pairs(l: int) -> str:
    return f"WITH {factors(LINE_CELLS, LINE, l)} SELECT u.cycle, u.lun, u.extent AS u_extent, v.extent AS v_extent, round({score(4)}, 6) AS score FROM f u JOIN f v ON u.cycle = v.cycle AND u.lun = v.lun"


TOP_NEIGHBOURS = f"""WITH {factors(LINE_CELLS, LINE, 2)},
    p AS (SELECT u.cycle, u.extent AS u_extent, v.extent AS v_extent, {score(4)} AS score, row_number() OVER (PARTITION BY u.cycle, u.lun, u.extent ORDER BY round({score(4)}, 12) DESC, v.lun, v.extent) AS rank
          FROM f u JOIN f v ON u.cycle = v.cycle AND (u.lun <> v.lun OR u.extent <> v.extent))
    SELECT cycle, u_extent, v_extent, rank, round(score, 6) AS score FROM p WHERE rank <= 3"""

PATTERN_BLOCK = f"WITH {steps(LINE_CELLS, LINE)} " + " UNION ALL ".join(
    f"SELECT s.cycle, s.lun || ':' || CAST(s.extent AS VARCHAR) AS src, '{p}' AS dst, round({C * (1 - C)} * s{j} + {C * (1 - C) ** 3} * (" + " + ".join(f"s{i} * b{i}_{j}" for i in range(4)) + "), 6) AS score FROM s JOIN b USING (cycle)" for j, p in enumerate(LINE)
)

ROW_MASS = f"WITH c AS ({event_cells(DAY)}) SELECT cycle, {round(sum(C * (1 - C) ** (2 * k) for k in range(1, 5)), 6)}::DOUBLE AS low, {round(sum(C * (1 - C) ** (2 * k) for k in range(1, 5)), 6)}::DOUBLE AS high FROM c GROUP BY cycle"


def individual(cells: str, _) -> str:
    return f"""WITH c AS ({cells}), s AS (SELECT pattern, count(*) OVER p AS n, round(cnt / max(cnt) OVER p, 9) AS s FROM c WINDOW p AS (PARTITION BY cycle, pattern)),
        g AS (SELECT pattern, CASE WHEN s >= 0.9 THEN '[0.9,1]' WHEN s > 0.5 THEN '(0.5,0.9)' ELSE '[0,0.5]' END AS band, CAST(sum(n) AS DOUBLE) AS pairs FROM s GROUP BY ALL)
        SELECT pattern, band, pairs, round(pairs / sum(pairs) OVER (PARTITION BY pattern), 6) AS share FROM g"""


WITHIN_ACROSS = f"""WITH c AS ({LINE_CELLS}), e AS (SELECT cycle, pattern, sum(cnt) AS e FROM c GROUP BY ALL),
    p AS (SELECT u.pattern, u.lun = v.lun AS same, {W2} * v.cnt / e.e AS s FROM c u JOIN c v ON u.cycle = v.cycle AND u.pattern = v.pattern AND (u.lun <> v.lun OR u.extent <> v.extent) JOIN e ON e.cycle = u.cycle AND e.pattern = u.pattern)
    SELECT pattern, round(avg(s) FILTER (WHERE same), 6) AS within, round(avg(s) FILTER (WHERE NOT same), 6) AS across FROM p GROUP BY pattern"""


def unified(cells: str, patterns: tuple[str, ...]) -> str:
    m = len(patterns)
    return f"""WITH {factors(cells, patterns, 4)},
        o AS (SELECT *, {' + '.join(f'l{j} * a{j}' for j in range(m))} AS own FROM f),
        p AS (SELECT round(sqrt(({score(m)}) * ({score(m, 'v', 'u')}) / (u.own * v.own)), 9) AS s FROM o u JOIN o v ON u.cycle = v.cycle),
        g AS (SELECT CASE WHEN s >= 0.9 THEN '[0.9,1]' WHEN s > 0.5 THEN '(0.5,0.9)' ELSE '[0,0.5]' END AS band, CAST(count(*) AS DOUBLE) AS pairs FROM p GROUP BY ALL)
        SELECT band, pairs, round(pairs / sum(pairs) OVER (), 6) AS share FROM g"""


DOMINANCE = f"WITH {factors(LINE_CELLS, LINE, 4)}, p AS (SELECT {score(4)} AS s, {', '.join(f'u.w{j} AS u{j}, v.w{j} AS v{j}, v.a{j} AS a{j}' for j in range(4))} FROM f u JOIN f v ON u.cycle = v.cycle) " + " UNION ALL ".join(f"SELECT '{p}' AS pattern, round(corr(s, a{j}) FILTER (WHERE u{j} > 0 AND v{j} > 0), 5) AS corr FROM p" for j, p in enumerate(LINE))


def density(m: int) -> str:
    """CTE t: density of every extent and whether it is a local maximum, from f."""
    return f"""n AS (SELECT f.*, ({' + '.join(f'l{j} * (x{j} - a{j})' for j in range(m))}) AS density FROM f JOIN (SELECT cycle, {', '.join(f'sum(a{j}) AS x{j}' for j in range(m))} FROM f GROUP BY cycle) USING (cycle)),
        t AS (SELECT n.*, {' AND '.join(f'(w{j} <= 0 OR round(density, 12) >= y{j})' for j in range(m))} AS is_max FROM n JOIN (SELECT cycle, {', '.join(f'max(CASE WHEN w{j} > 0 THEN round(density, 12) END) AS y{j}' for j in range(m))} FROM n GROUP BY cycle) USING (cycle)),
        h AS (SELECT * FROM (SELECT t.*, row_number() OVER (PARTITION BY cycle ORDER BY is_max DESC, round(density, 12) DESC, lun, extent) - 1 AS cluster FROM t) WHERE cluster < 3)"""


DENSITY_SEEDS = f"WITH {factors(event_cells(DAY), EVENT, 4)}, {density(5)} SELECT cycle, cluster, lun, extent, round(density, 6) AS density, is_max FROM h"


def placed(m: int, f: str, h: str, k: str) -> str:
    """CTE k: members of f with the cluster and score of the nearest centroid of h."""
    return f"""{k} AS (SELECT u.*, q.cluster, q.score FROM {f} u JOIN (
          SELECT u.cycle, u.lun, u.extent, v.cluster, round({score(m)}, 12) AS score,
            row_number() OVER (PARTITION BY u.cycle, u.lun, u.extent ORDER BY (u.lun = v.lun AND u.extent = v.extent) DESC, round({score(m)}, 12) DESC, v.cluster) AS r
          FROM {f} u JOIN {h} v ON u.cycle = v.cycle) q ON u.cycle = q.cycle AND u.lun = q.lun AND u.extent = q.extent AND q.r = 1)"""


def medoids(m: int, k: str, h: str) -> str:
    """CTE h: the member of each cluster whose scores over its members are nearest to the average ones, pair by pair."""
    return f"""{h}c AS (SELECT cycle, cluster, {', '.join(f'avg(l{j}) AS c{j}' for j in range(m))} FROM {k} GROUP BY ALL),
        {h}d AS (SELECT u.cycle, u.cluster, u.lun, u.extent, round(sum(power({' + '.join(f'(u.l{j} - c.c{j}) * v.a{j}' for j in range(m))}, 2)), 12) AS d
              FROM {k} u JOIN {h}c c ON u.cycle = c.cycle AND u.cluster = c.cluster JOIN {k} v ON u.cycle = v.cycle AND u.cluster = v.cluster GROUP BY ALL),
        {h} AS (SELECT u.* FROM {k} u JOIN (SELECT *, row_number() OVER (PARTITION BY cycle, cluster ORDER BY d, lun, extent) AS r FROM {h}d) x
              ON u.cycle = x.cycle AND u.cluster = x.cluster AND u.lun = x.lun AND u.extent = x.extent AND x.r = 1)"""


def votes(m: int, k: str, h: str, v: str) -> str:
    """CTE v: new weights al0.. from weights of 1."""
    vote = lambda i: f"CASE WHEN u.w{i} + c.w{i} > 0 THEN CAST(1 - abs(u.w{i} - c.w{i}) / (u.w{i} + c.w{i}) > 0.5 AS INT) ELSE 1 END"
    total = " + ".join(f"v{i}" for i in range(m))
    return f"""{v}n AS (SELECT u.cycle, {', '.join(f'CAST(sum({vote(i)}) AS DOUBLE) AS v{i}' for i in range(m))} FROM {k} u JOIN {h} c ON u.cycle = c.cycle AND u.cluster = c.cluster GROUP BY u.cycle),
        {v} AS (SELECT cycle, {', '.join(f'CASE WHEN {total} > 0 THEN (1 + {m} * v{i} / ({total})) / 2 ELSE 1 END AS al{i}' for i in range(m))} FROM {v}n)"""


ROUND1 = f"WITH {factors(LINE_CELLS, LINE, 4)}, {density(4)}, {placed(4, 'f', 'h', 'k1')}"
SPATIAL_ROUND1 = ROUND1 + " SELECT cycle, extent, cluster, round(score, 6) AS score FROM k1"
SPATIAL_MEDOIDS = ROUND1 + f", {medoids(4, 'k1', 'h1')} SELECT cycle, cluster, lun, extent FROM h1"
VOTES = ROUND1 + f", {medoids(4, 'k1', 'h1')}, {votes(4, 'k1', 'h1', 'v1')} " + " UNION ALL ".join(f"SELECT cycle, '{p}' AS pattern, round(al{i}, 6) AS alpha FROM v1" for i, p in enumerate(LINE))
OBJECTIVE = (
    ROUND1
    + f""", z AS (SELECT u.cycle, u.cluster AS p, v.cluster AS q, avg({score(4)}) AS sim FROM k1 u JOIN k1 v ON u.cycle = v.cycle GROUP BY ALL)
    SELECT cycle, CASE WHEN coalesce(sum(sim) FILTER (WHERE p <> q), 0) > 0 THEN round(sum(sim) FILTER (WHERE p = q) / sum(sim) FILTER (WHERE p <> q), 6) ELSE 'inf'::DOUBLE END AS objective FROM z GROUP BY cycle"""
)
_D2 = " + ".join(f"al{i} * w{i}" for i in range(4))
SPATIAL_ROUND2 = (
    ROUND1
    + f""", {medoids(4, 'k1', 'h1')}, {votes(4, 'k1', 'h1', 'v1')},
    s2 AS (SELECT cycle, lun, extent, w0, w1, w2, w3, a0, a1, a2, a3, {', '.join(f'al{i} * w{i} / ({_D2}) AS s{i}' for i in range(4))} FROM f JOIN v1 USING (cycle) WHERE ({_D2}) > 0),
    b2 AS (SELECT cycle, {', '.join(f'sum(a{i} * s{j}) AS b{i}_{j}' for i in range(4) for j in range(4))} FROM s2 GROUP BY cycle),
    f2 AS (SELECT s2.*, {left(4, 4)} FROM s2 JOIN b2 USING (cycle)),
    g2 AS (SELECT f2.*, h1.cluster FROM f2 JOIN h1 USING (cycle, lun, extent)), {placed(4, 'f2', 'g2', 'k2')}
    SELECT cycle, extent, cluster, round(score, 6) AS score FROM k2"""
)
CLUSTER_PROFILE = (
    ROUND1
    + f""", m AS (SELECT cycle, cluster, count(*) AS size, {', '.join(f'avg(w{i}) AS mean_{i}' for i in range(4))}, {', '.join(f'sum(w{i}) / sum(w0 + w1 + w2 + w3) AS p{i}' for i in range(4))} FROM k1 GROUP BY ALL)
    SELECT cycle, cluster, size, {', '.join(f'round(mean_{i}, 6) AS mean_{i}' for i in range(4))}, round(0 - ({' + '.join(f'CASE WHEN p{i} > 0 THEN p{i} * ln(p{i}) ELSE 0 END' for i in range(4))}), 6) AS diversity FROM m"""
)
QUALITY_FIXED = f"""WITH {factors(LINE_CELLS, LINE, 4)}, k AS (SELECT *, extent % 3 AS cluster FROM f),
    z AS (SELECT u.cycle, u.cluster AS p, v.cluster AS q, sum({score(4)}) AS mass FROM k u JOIN k v ON u.cycle = v.cycle GROUP BY ALL),
    d AS (SELECT cycle, min(mass) FILTER (WHERE p = q) / max(mass) FILTER (WHERE p < q) AS dunn FROM z GROUP BY cycle),
    h AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY cycle, cluster ORDER BY extent, lun) AS r FROM k) WHERE r = 1),
    mu AS (SELECT u.cycle, u.cluster, avg({score(4)}) AS mu FROM k u JOIN h v ON u.cycle = v.cycle AND u.cluster = v.cluster GROUP BY ALL),
    r AS (SELECT u.cycle, u.cluster AS p, max(coalesce(({score(4)}) / nullif(x.mu + y.mu, 0), 0)) AS r FROM h u JOIN h v ON u.cycle = v.cycle AND u.cluster <> v.cluster
          JOIN mu x ON x.cycle = u.cycle AND x.cluster = u.cluster JOIN mu y ON y.cycle = v.cycle AND y.cluster = v.cluster GROUP BY ALL)
    SELECT cycle, round(dunn, 6) AS dunn, round(avg(r.r), 6) AS dbi FROM d JOIN r USING (cycle) GROUP BY cycle, dunn"""

# --- temporal ---


def cycle_sims(cells: str, patterns: tuple[str, ...], idle: str = "similar") -> str:
    """CTE sims: i, j, pattern, sim by extents."""
    neither = "n - act_i - act_j + com"
    alike = "com * CASE WHEN com > 0 THEN 1 - sqrt(greatest(0, x + y - 2 * z) / (x + y + 2 * z)) ELSE 0 END"
    sim = {"similar": f"({alike} + {neither}) / n", "dissimilar": f"{alike} / n", "skip": f"coalesce({alike} / nullif(act_i + act_j - com, 0), 1)"}[idle]
    names = ", ".join(f"'{p}'" for p in patterns)
    return f"""c AS ({cells}), nn AS (SELECT CAST(count(DISTINCT (lun, extent)) AS DOUBLE) AS n FROM c),
        y AS (SELECT c.*, cnt * cnt / sum(cnt) OVER (PARTITION BY cycle, pattern) AS v FROM c),
        q AS (SELECT cycle, pattern, sum(v * v) AS xx, count(*) AS act FROM y GROUP BY ALL),
        z AS (SELECT a.cycle AS i, b.cycle AS j, a.pattern, sum(a.v * b.v) AS z, count(*) AS com FROM y a JOIN y b ON a.pattern = b.pattern AND a.lun = b.lun AND a.extent = b.extent AND a.cycle < b.cycle GROUP BY ALL),
        g AS (SELECT a.cycle AS i, b.cycle AS j, p.pattern FROM (SELECT DISTINCT cycle FROM c) a JOIN (SELECT DISTINCT cycle FROM c) b ON a.cycle < b.cycle CROSS JOIN (SELECT unnest([{names}]) AS pattern) p),
        j AS (SELECT g.i, g.j, g.pattern, nn.n, coalesce(a.xx, 0) AS x, coalesce(b.xx, 0) AS y, coalesce(a.act, 0) AS act_i, coalesce(b.act, 0) AS act_j, coalesce(z.z, 0) AS z, coalesce(z.com, 0) AS com
              FROM g CROSS JOIN nn LEFT JOIN q a ON a.cycle = g.i AND a.pattern = g.pattern LEFT JOIN q b ON b.cycle = g.j AND b.pattern = g.pattern LEFT JOIN z ON z.i = g.i AND z.j = g.j AND z.pattern = g.pattern),
        sims AS (SELECT i, j, pattern, {sim} AS sim FROM j)"""


def unified_cycles(cells: str, patterns: tuple[str, ...]) -> str:
    return cycle_sims(cells, patterns) + f", u AS (SELECT i, j, sum(sim / {len(patterns)}) AS sim FROM sims GROUP BY ALL)"


CYCLE_THREE = stacked(
    {
        f"{a}-{b}": f"""WITH c AS ({event_cells(DAY)}), y AS (SELECT c.*, cnt * cnt / sum(cnt) OVER (PARTITION BY cycle, pattern) AS v FROM c),
        x AS (SELECT DISTINCT c.lun, c.extent, p.pattern FROM c CROSS JOIN (SELECT DISTINCT pattern FROM c) p),
        m AS (SELECT x.*, a.v AS va, b.v AS vb FROM x LEFT JOIN (SELECT * FROM y WHERE cycle = {19723 + a}) a USING (lun, extent, pattern) LEFT JOIN (SELECT * FROM y WHERE cycle = {19723 + b}) b USING (lun, extent, pattern)),
        t AS (SELECT pattern, sum(coalesce(va * va, 0)) AS xx, sum(coalesce(vb * vb, 0)) AS yy, sum(coalesce(va * vb, 0)) AS zz FROM m GROUP BY pattern)
        SELECT pattern, round(avg(CASE WHEN va IS NULL AND vb IS NULL THEN 1 WHEN va IS NULL OR vb IS NULL THEN 0 ELSE 1 - sqrt(greatest(0, xx + yy - 2 * zz) / (xx + yy + 2 * zz)) END), 6) AS mean FROM m JOIN t USING (pattern) GROUP BY pattern"""
        for a, b in ((0, 1), (0, 20), (1, 20))
    },
    "pair",
)

ENTROPY = f"""WITH c AS ({ORDER_CELLS}), l AS (SELECT DISTINCT cycle, cycle % 3 AS cluster FROM c), x AS (SELECT DISTINCT lun, extent FROM c),
    g AS (SELECT l.cluster, x.lun, x.extent, p.pattern, coalesce(c.cnt, 0) AS cnt FROM l CROSS JOIN x CROSS JOIN (SELECT DISTINCT pattern FROM c) p LEFT JOIN c ON c.cycle = l.cycle AND c.lun = x.lun AND c.extent = x.extent AND c.pattern = p.pattern),
    n AS (SELECT cluster, lun, extent, pattern, cnt, count(*) AS k FROM g GROUP BY ALL),
    r AS (SELECT pattern, k / sum(k) OVER (PARTITION BY cluster, lun, extent, pattern) AS r FROM n)
    SELECT pattern, round(0.2 * sum(-r * ln(r)), 6) AS entropy FROM r GROUP BY pattern"""

PREDICT = f"""WITH {unified_cycles(ORDER_CELLS, ORDER)}, l AS (SELECT max(cycle) - 1 AS here FROM c),
    p AS (SELECT i + 1 AS cycle FROM u, l WHERE j = here ORDER BY round(sim, 12) DESC, i DESC LIMIT 3)
    SELECT lun, extent, pattern, round(sum(cnt) / 3, 6) AS cnt FROM c WHERE cycle IN (SELECT cycle FROM p) GROUP BY ALL"""

_BOTH = "SELECT i, j, sim FROM u UNION ALL SELECT j, i, sim FROM u"
TEMPORAL_ROUND1 = f"""WITH {unified_cycles(LINE_CELLS, LINE)}, bb AS ({_BOTH}), dn AS (SELECT i AS cycle, sum(sim) AS density FROM bb GROUP BY i),
    nr AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY round(sim, 12) DESC, j) AS r FROM bb),
    bs AS (SELECT i AS cycle, max(round(density, 12)) AS best FROM nr JOIN dn ON dn.cycle = nr.j WHERE r <= 5 GROUP BY i),
    hd AS (SELECT cycle, row_number() OVER (ORDER BY (best IS NULL OR round(density, 12) >= best) DESC, round(density, 12) DESC, cycle) - 1 AS cluster FROM dn LEFT JOIN bs USING (cycle) QUALIFY cluster < 4),
    pl AS (SELECT bb.i AS cycle, hd.cluster, round(sim, 12) AS s FROM bb JOIN hd ON hd.cycle = bb.j UNION ALL SELECT cycle, cluster, 2.0 FROM hd)
    SELECT cycle, cluster, round(least(s, 1.0), 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY cycle ORDER BY s DESC, cluster) AS r FROM pl) WHERE r = 1"""

# --- hotspots ---


def temps(cells: str) -> str:
    return f"""c AS ({cells}), q AS (SELECT pattern, quantile_cont(cnt, 0.5) AS a, quantile_cont(cnt, 0.9) AS b FROM c GROUP BY pattern),
        t AS (SELECT c.*, CASE WHEN cnt > b THEN 'hot' WHEN cnt > a THEN 'warm' ELSE 'cold' END AS temp FROM c JOIN q USING (pattern)), nn AS (SELECT count(DISTINCT (lun, extent)) AS n FROM c)"""


HOT = {"events": (event_cells(QUARTER_HOUR), 96), "lineitem": (LINE_CELLS, 12)}


def hot(name: str) -> str:
    cells, k = HOT[name]
    return temps(cells) + f", hot AS (SELECT CAST(floor(cycle / {k}) AS BIGINT) AS win, lun, extent, pattern, cycle FROM t WHERE temp = 'hot')"


def both_hot(select: str) -> str:
    return stacked({k: f"WITH {hot(k)} {select}" for k in HOT})


_PER = "per AS (SELECT win, pattern, lun, extent, count(*) AS n_cycles FROM hot GROUP BY ALL)"
POPULATION = 'SELECT win AS "window", pattern, count(DISTINCT (lun, extent)) AS extents, round(100.0 * count(DISTINCT (lun, extent)) / any_value(n), 6) AS pct FROM hot, nn GROUP BY ALL'


def duration(minutes: tuple[int, ...]) -> str:
    return f"WITH {hot('events')}, {_PER} SELECT pattern, minutes, round(avg(CASE WHEN n_cycles * 15 > minutes THEN 1.0 ELSE 0.0 END), 6) AS share FROM per CROSS JOIN (SELECT unnest({[float(m) for m in minutes]}::DOUBLE[]) AS minutes) GROUP BY ALL"


TEMPERATURE_FIXED = f"""WITH w AS ({wide(LINE_CELLS, LINE)}),
    l AS ({' UNION ALL '.join(f"SELECT cycle, lun, extent, extent % 3 AS cluster, '{p}' AS pattern, w{i} AS cnt FROM w" for i, p in enumerate(LINE))}),
    m AS (SELECT cycle, pattern, cluster, round(avg(cnt), 9) AS mean FROM l GROUP BY ALL),
    r AS (SELECT *, row_number() OVER (PARTITION BY cycle, pattern ORDER BY mean DESC, cluster) AS r, count(*) OVER (PARTITION BY cycle, pattern) AS n FROM m)
    SELECT l.cycle, l.pattern, CASE WHEN r.r = 1 THEN 'hot' WHEN r.r = r.n THEN 'cold' ELSE 'warm' END AS temp, count(*) AS cells
    FROM l JOIN r ON r.cycle = l.cycle AND r.pattern = l.pattern AND r.cluster = l.cluster WHERE l.cnt > 0 GROUP BY ALL"""

# --- sums of series, repair, quotients ---

_M = range(4)
#: Powers of .64 times the month's matrix, applied to the places 1 to 4.
SERIES = f"""WITH RECURSIVE {steps(LINE_CELLS, LINE)},
    v AS (SELECT cycle, 0 AS k, 1.0::DOUBLE AS v0, 2.0::DOUBLE AS v1, 3.0::DOUBLE AS v2, 4.0::DOUBLE AS v3 FROM b
      UNION ALL SELECT v.cycle, k + 1, {', '.join('0.64 * (' + ' + '.join(f'b{i}_{j} * v{j}' for j in _M) + ')' for i in _M)} FROM v JOIN b ON b.cycle = v.cycle WHERE k < 90),
    t AS (SELECT cycle, k, v0 + 2 * v1 + 3 * v2 + 4 * v3 AS t FROM v)
    SELECT cycle, CAST(l AS BIGINT) AS l, round(sum(t), 6) AS total FROM t CROSS JOIN (SELECT unnest([1, 2, 3, -1]) AS l) WHERE l < 0 OR k <= l GROUP BY ALL"""
_G = {(p, q): " + ".join(f"0.4096 * b{p}_{j} * b{q}_{j}" for j in _M) for p in range(3) for q in range(3)}
#: The rank of three rows by the minors of their Gram matrix.
REPAIR = f"""WITH {steps(LINE_CELLS, LINE)}, g AS (SELECT cycle, {', '.join(f'{x} AS g{p}{q}' for (p, q), x in _G.items())} FROM b)
    SELECT cycle, CAST(CASE WHEN g00 * (g11 * g22 - g12 * g21) - g01 * (g10 * g22 - g12 * g20) + g02 * (g10 * g21 - g11 * g20) > 1e-16 THEN 3
      WHEN greatest(g00 * g11 - g01 * g10, g00 * g22 - g02 * g20, g11 * g22 - g12 * g21) > 1e-16 THEN 2 WHEN greatest(g00, g11, g22) > 1e-16 THEN 1 ELSE 0 END AS BIGINT) AS rank_before,
      4::BIGINT AS rank_after, true AS near FROM g"""
CURVE = f"""WITH c AS ({LINE_CELLS}), s AS (SELECT cycle, pattern, extent % 3 AS cluster, count(*) AS n, sum(cnt) AS s FROM c GROUP BY ALL),
    e AS (SELECT cycle, pattern, sum(cnt) AS e FROM c GROUP BY ALL),
    fg AS (SELECT p.pattern, sum(CASE WHEN p.cluster = q.cluster THEN q.s / e.e / q.n ELSE 0 END) AS f, sum(CASE WHEN p.cluster <> q.cluster THEN q.s / e.e / q.n ELSE 0 END) AS g
      FROM s p JOIN s q ON p.cycle = q.cycle AND p.pattern = q.pattern JOIN e ON e.cycle = p.cycle AND e.pattern = p.pattern GROUP BY p.pattern),
    curve AS (SELECT x / 16.0::DOUBLE AS gamma, max(f - x / 16.0::DOUBLE * g) AS gap FROM fg CROSS JOIN (SELECT unnest(range(17)) AS x) GROUP BY x)"""
_SAMPLE = f"SELECT c.* FROM ({LINE_CELLS}) c JOIN (SELECT DISTINCT lun, extent FROM ({LINE_CELLS}) ORDER BY lun, extent LIMIT 4) USING (lun, extent)"
_Q = (1 - C) ** 2
_NEXT = lambda a: ", ".join("(" + " + ".join(f"{a}.b{i}_{k} * b.b{k}_{j}" for k in _M) + f") AS b{i}_{j}" for i in _M for j in _M)
_WALK = lambda j, terms: f"{W2} * (s{j}" + "".join(f" + {_Q ** t} * (" + " + ".join(f"s{i} * {a}.b{i}_{j}" for i in _M) + ")" for t, a in terms) + ")"
_POWERS = (("2", ()), ("4", ((1, "b"),)), ("8", ((1, "b"), (2, "b2"), (3, "b3"))))


def walk_powers(cells: str, powers=_POWERS) -> str:
    """CTEs up to f: factors of walks of each length, over four patterns."""
    return f"""{steps(cells, LINE)}, b2 AS (SELECT b.cycle, {_NEXT('b')} FROM b), b3 AS (SELECT b.cycle, {_NEXT('b2')} FROM b JOIN b2 USING (cycle)),
    f AS ({' UNION ALL '.join(f"SELECT {l}::BIGINT AS l, s.cycle, s.extent, {', '.join(f'{_WALK(j, terms)} AS l{j}' for j in _M)}, a0, a1, a2, a3 FROM s JOIN b ON b.cycle = s.cycle JOIN b2 ON b2.cycle = s.cycle JOIN b3 ON b3.cycle = s.cycle" for l, terms in powers)})"""


TABLE1 = f"WITH {walk_powers(_SAMPLE)} SELECT u.cycle, u.l, u.extent AS u_extent, v.extent AS v_extent, round({score(4)}, 6) AS score FROM f u JOIN f v ON u.l = v.l AND u.cycle = v.cycle"


def case(name: str, rows: list[list[str]], pairs: list[tuple[int, int]]) -> str:
    """Pairs of a small graph for every month, from the counts w0..w3 of the trace's first extent (x random, y sequential)."""
    base = f"SELECT *, w0 + w1 AS x, w2 + w3 AS y FROM ({wide(LINE_CELLS, LINE)}) JOIN (SELECT DISTINCT lun, extent FROM ({LINE_CELLS}) ORDER BY lun, extent LIMIT 1) USING (lun, extent)"
    cells = " UNION ALL ".join(f"SELECT cycle, 'u{i}' AS lun, {i}::BIGINT AS extent, '{LINE[j]}' AS pattern, CAST({c} AS DOUBLE) AS cnt FROM ({base})" for i, row in enumerate(rows) for j, c in enumerate(row))
    wanted = " OR ".join(f"(u.extent = {u} AND v.extent = {v})" for u, v in pairs)
    return f"(WITH {walk_powers(cells, _POWERS[2:])} SELECT u.cycle, '{name}' AS example, u.extent AS u_extent, v.extent AS v_extent, round({score(4)}, 6) AS score FROM f u JOIN f v ON u.cycle = v.cycle WHERE {wanted})"


_TWO, _TENTH = ["x", "y"], ["x / 10", "y / 10"]
CASE_1 = case("1", [["w0", "w1", "w2", "w3"], ["w0", "w1", "w2", "w3"], ["w0", "CASE WHEN w0 > 0 THEN 0 ELSE w1 END", "CASE WHEN w0 + w1 > 0 THEN 0 ELSE w2 END", "CASE WHEN w0 + w1 + w2 > 0 THEN 0 ELSE w3 END"]], [(0, 1), (0, 2)])
CASE_2 = case("2a", [_TWO, _TWO], [(0, 1)]) + " UNION ALL " + case("2b", [["x", "y / 10"], ["x / 10", "y"]], [(0, 1)])
CASE_3 = " UNION ALL ".join((case("3", [_TWO, _TWO, _TENTH, _TENTH], [(0, 1), (2, 3)]), case("3a", [_TWO, _TWO], [(0, 1)]), case("3b", [_TENTH, _TENTH], [(0, 1)])))
CASE_4 = " UNION ALL ".join(case(f"4-{k}", [_TWO, _TWO, [f"x * {k} / 10", "y / 4"]], [(0, 1)]) for k in (1, 10, 100))

_ALIKE = "(" + " + ".join(f"CASE WHEN u.w{i} + v.w{i} > 0 THEN 1 - abs(u.w{i} - v.w{i}) / (u.w{i} + v.w{i}) ELSE 1 END" for i in range(4)) + ") / 4"
KMEDOIDS1 = f"""WITH w AS ({wide(LINE_CELLS, LINE)}), d AS (SELECT u.cycle, u.lun, u.extent, round(sum(round({_ALIKE}, 12)), 9) AS d FROM w u JOIN w v ON u.cycle = v.cycle GROUP BY ALL),
    h AS (SELECT w.*, q FROM (SELECT *, row_number() OVER (PARTITION BY cycle ORDER BY d DESC, lun, extent) - 1 AS q FROM d) x JOIN w USING (cycle, lun, extent) WHERE q < 3),
    a AS (SELECT u.cycle, u.lun, u.extent, v.q, row_number() OVER (PARTITION BY u.cycle, u.lun, u.extent ORDER BY (u.lun = v.lun AND u.extent = v.extent) DESC, round({_ALIKE}, 12) DESC, v.q) AS r FROM w u JOIN h v ON u.cycle = v.cycle)
    SELECT cycle, extent, q AS cluster FROM a WHERE r = 1"""
KMEANS1 = f"""WITH w AS ({wide(LINE_CELLS, LINE)}), o AS (SELECT *, row_number() OVER (PARTITION BY cycle ORDER BY w0 + w1 + w2 + w3, lun, extent) - 1 AS r, count(*) OVER (PARTITION BY cycle) AS n FROM w),
    s AS (SELECT o.*, q FROM o CROSS JOIN (SELECT unnest(range(3)) AS q) WHERE q < least(3, n) AND r = CAST(floor((q + 0.5) * n / least(3, n)) AS BIGINT)),
    a AS (SELECT u.cycle, u.lun, u.extent, v.q, row_number() OVER (PARTITION BY u.cycle, u.lun, u.extent ORDER BY round({' + '.join(f'power(u.w{i} - v.w{i}, 2)' for i in range(4))}, 9), v.q) AS r FROM w u JOIN s v ON u.cycle = v.cycle)
    SELECT cycle, extent, q AS cluster FROM a WHERE r = 1"""
PATHS = f"""WITH RECURSIVE c AS ({_SAMPLE}), n AS (SELECT cycle, lun || ':' || extent AS x, pattern, cnt FROM c),
    h AS (SELECT lun || ':' || extent AS x, row_number() OVER (ORDER BY lun, extent) AS r FROM (SELECT DISTINCT lun, extent FROM c)),
    st AS (SELECT cycle, x AS src, pattern AS dst, cnt / sum(cnt) OVER (PARTITION BY cycle, x) AS p FROM n UNION ALL SELECT cycle, pattern, x, cnt / sum(cnt) OVER (PARTITION BY cycle, pattern) FROM n),
    wk AS (SELECT cycle, src || '>' || dst AS path, dst, p, 1 AS k FROM st WHERE src = (SELECT x FROM h WHERE r = 1) UNION ALL SELECT wk.cycle, path || '>' || st.dst, st.dst, wk.p * st.p, k + 1 FROM wk JOIN st ON st.cycle = wk.cycle AND st.src = wk.dst WHERE k < 4)
    SELECT cycle, path, round(p, 6) AS p FROM wk WHERE dst = (SELECT x FROM h WHERE r = 2)"""

START_ROUND1 = f"""WITH {steps(LINE_CELLS, LINE, "SELECT DISTINCT cycle, 2.0::DOUBLE AS al0, 1.0::DOUBLE AS al1, 0.5::DOUBLE AS al2, 0.5::DOUBLE AS al3 FROM w")},
    f AS (SELECT s.*, {left(4, 4)} FROM s JOIN b USING (cycle)), {density(4)}, {placed(4, 'f', 'h', 'k1')} SELECT cycle, extent, cluster, round(score, 6) AS score FROM k1"""
NEAR_MAXIMA = f"""WITH {factors(LINE_CELLS, LINE, 4)}, {density(4)},
    p AS (SELECT u.cycle, u.lun, u.extent, round(v.density, 12) AS d, row_number() OVER (PARTITION BY u.cycle, u.lun, u.extent ORDER BY round({score(4)}, 12) DESC, v.lun, v.extent) AS r
          FROM t u JOIN t v ON u.cycle = v.cycle AND (u.lun <> v.lun OR u.extent <> v.extent)),
    x AS (SELECT cycle, lun, extent, max(d) AS best FROM p WHERE r <= 3 GROUP BY ALL)
    SELECT t.cycle, t.extent, x.best IS NULL OR round(t.density, 12) >= x.best AS is_max FROM t LEFT JOIN x ON x.cycle = t.cycle AND x.lun = t.lun AND x.extent = t.extent"""


def cycle_quality(cells: str, patterns: tuple[str, ...]) -> str:
    return f"""WITH {unified_cycles(cells, patterns)}, y2 AS (SELECT DISTINCT cycle FROM c), al AS (SELECT i, j, sim FROM u UNION ALL SELECT j, i, sim FROM u UNION ALL SELECT cycle, cycle, 1.0 FROM y2),
        la AS (SELECT k, cycle, cycle % k AS cluster FROM y2 CROSS JOIN (SELECT unnest([2, 3]) AS k)), hd AS (SELECT k, cluster, min(cycle) AS cycle FROM la GROUP BY ALL),
        ma AS (SELECT a.k, a.cluster AS p, b.cluster AS q, sum(sim) AS mass, avg(sim) AS mean FROM al JOIN la a ON a.cycle = al.i JOIN la b ON b.cycle = al.j AND b.k = a.k GROUP BY ALL),
        du AS (SELECT k, min(mass) FILTER (WHERE p = q) / max(mass) FILTER (WHERE p < q) AS dunn, min(mean) FILTER (WHERE p = q) / max(mean) FILTER (WHERE p < q) AS dunn_mean FROM ma GROUP BY k),
        mu AS (SELECT h.k, h.cluster, avg(sim) AS mu FROM hd h JOIN la ON la.k = h.k AND la.cluster = h.cluster JOIN al ON al.i = la.cycle AND al.j = h.cycle GROUP BY ALL),
        ra AS (SELECT a.k, a.cluster AS p, max(coalesce(sim / nullif(x.mu + z.mu, 0), 0)) AS r FROM hd a JOIN hd b ON a.k = b.k AND a.cluster <> b.cluster JOIN al ON al.i = a.cycle AND al.j = b.cycle
               JOIN mu x ON x.k = a.k AND x.cluster = a.cluster JOIN mu z ON z.k = b.k AND z.cluster = b.cluster GROUP BY ALL)
        SELECT du.k, round(dunn, 6) AS dunn, round(dunn_mean, 6) AS dunn_mean, round(avg(r), 6) AS dbi FROM du JOIN ra ON ra.k = du.k GROUP BY du.k, dunn, dunn_mean"""


def cycle_attributes(cells: str) -> str:
    """Attribute similarity over all (extent, pattern) pairs of the trace, idle ones too, by joining every cycle with every pair."""
    return f"""WITH c AS ({cells}), x AS (SELECT * FROM (SELECT DISTINCT lun, extent FROM c) CROSS JOIN (SELECT DISTINCT pattern FROM c)), y AS (SELECT DISTINCT cycle FROM c),
        g AS (SELECT y.cycle, x.*, coalesce(c.cnt, 0) AS cnt FROM y CROSS JOIN x LEFT JOIN c ON c.cycle = y.cycle AND c.lun = x.lun AND c.extent = x.extent AND c.pattern = x.pattern)
        SELECT a.cycle AS i, b.cycle AS j, round(avg(CASE WHEN a.cnt + b.cnt > 0 THEN 1 - abs(a.cnt - b.cnt) / (a.cnt + b.cnt) ELSE 1 END), 6) AS alike, round(sum(a.cnt * b.cnt), 6) AS dot
        FROM g a JOIN g b ON a.lun = b.lun AND a.extent = b.extent AND a.pattern = b.pattern AND a.cycle < b.cycle GROUP BY ALL"""


SQL: dict[str, str] = {
    "w_cells_events": event_cells(QUARTER_HOUR),
    "w_cells_lineitem": LINE_CELLS,
    "w_cells_orders": ORDER_CELLS,
    "w_trace_summary": each(summary),
    "w_cycle_groups": each(groups),
    "w_lun_day": f"WITH c AS ({event_cells(QUARTER_HOUR)}), d AS (SELECT CAST(ceil(min(cycle) / 96) * 96 AS BIGINT) AS a FROM c) SELECT lun, CAST(floor((cycle - a) / 4) AS BIGINT) AS hour, pattern, sum(cnt) AS cnt FROM c, d WHERE cycle >= a AND cycle < a + 96 GROUP BY ALL",
    "w_totals": f"SELECT cycle, extent, w0 + w1 AS random, w2 + w3 AS sequential FROM ({wide(LINE_CELLS, LINE)})",
    "w_table1": TABLE1,
    "w_paths": PATHS,
    "w_structure_edges": each(shared_patterns, ("events", "lineitem")),
    "w_reachable": f"WITH c AS ({LINE_CELLS}), p AS (SELECT DISTINCT a.cycle, a.pattern, b.pattern AS other FROM c a JOIN c b USING (cycle, lun, extent)) SELECT DISTINCT p.cycle, p.pattern, p.other FROM p",
    "w_case_1": CASE_1,
    "w_case_2": CASE_2,
    "w_case_3": CASE_3,
    "w_case_4": CASE_4,
    "w_walk_pairs_l2": walk_pairs(2),
    "w_walk_pairs_l4": walk_pairs(4),
    "w_top_neighbours": TOP_NEIGHBOURS,
    "w_walk_pattern_block": PATTERN_BLOCK,
    "w_row_mass": ROW_MASS,
    "w_pattern_similarity": each(individual, ("events", "lineitem")),
    "w_within_across_lun": WITHIN_ACROSS,
    "w_unified_similarity": each(unified),
    "w_dominance": DOMINANCE,
    "w_density_seeds": DENSITY_SEEDS,
    "w_spatial_round1": SPATIAL_ROUND1,
    "w_spatial_medoids": SPATIAL_MEDOIDS,
    "w_votes": VOTES,
    "w_objective_round1": OBJECTIVE,
    "w_spatial_round2": SPATIAL_ROUND2,
    "w_cluster_profile": CLUSTER_PROFILE,
    "w_start_weights_round1": START_ROUND1,
    "w_near_maxima": NEAR_MAXIMA,
    "w_cycle_pattern_similarity": each(lambda c, p: f"WITH {cycle_sims(c, p)} SELECT i, j, pattern, round(sim, 6) AS sim FROM sims"),
    "w_cycle_idle_forms": stacked({k: f"WITH {cycle_sims(event_cells(DAY), EVENT, k)} SELECT pattern, round(avg(sim), 6) AS mean FROM sims GROUP BY pattern" for k in ("similar", "dissimilar", "skip")}, "idle"),
    "w_cycle_unified": each(lambda c, p: f"WITH {unified_cycles(c, p)} SELECT i, j, round(sim, 6) AS sim FROM u"),
    "w_lag_profile": each(lambda c, p: f"WITH {unified_cycles(c, p)} SELECT j - i AS lag, count(*) AS pairs, round(avg(sim), 6) AS mean FROM u GROUP BY ALL"),
    "w_similar_blocks": f"WITH {unified_cycles(ORDER_CELLS, ORDER)}, k AS (SELECT i, i - row_number() OVER (ORDER BY i) AS g FROM u WHERE j = i + 1 AND round(sim, 9) >= 0.3) SELECT min(i) AS start, count(*) + 1 AS length FROM k GROUP BY g",
    "w_cycle_three": CYCLE_THREE,
    "w_entropy": ENTROPY,
    "w_cycle_objective": each(lambda c, p: f"""WITH {unified_cycles(c, p)}, y2 AS (SELECT DISTINCT cycle FROM c), al AS ({_BOTH} UNION ALL SELECT cycle, cycle, 1.0 FROM y2),
        ma AS (SELECT i % 3 AS p, j % 3 AS q, avg(sim) AS sim FROM al GROUP BY ALL), ib AS (SELECT sum(sim) FILTER (WHERE p = q) AS a, sum(sim) FILTER (WHERE p <> q) AS b FROM ma)
        SELECT round(a, 6) AS inside, round(b, 6) AS between, round(a / b, 6) AS objective FROM ib"""),
    "w_beta_update": ENTROPY.replace("SELECT pattern, round(0.2 * sum(-r * ln(r)), 6) AS entropy FROM r GROUP BY pattern", ", h AS (SELECT pattern, 1 / greatest(0.2 * sum(-r * ln(r)), 1e-9) AS x FROM r GROUP BY pattern) SELECT pattern, round((0.2 + x / (SELECT sum(x) FROM h)) / 2, 6) AS beta FROM h"),
    "w_cosine_pairs": f"WITH {factors(LINE_CELLS, LINE, 4)}, o AS (SELECT *, {' + '.join(f'l{j} * a{j}' for j in range(4))} AS own FROM f) SELECT u.cycle, u.lun, u.extent AS u_extent, v.extent AS v_extent, round(sqrt(({score(4)}) * ({score(4, 'v', 'u')}) / (u.own * v.own)), 6) AS score FROM o u JOIN o v ON u.cycle = v.cycle AND u.lun = v.lun",
    "w_largest_scores": f"WITH {factors(LINE_CELLS, LINE, 2)}, p AS (SELECT u.cycle, {score(4)} AS s FROM f u JOIN f v ON u.cycle = v.cycle), t AS (SELECT cycle, s / max(s) OVER (PARTITION BY cycle) AS s FROM p) SELECT cycle, count(*) FILTER (WHERE round(s, 9) >= 0.5) AS half, count(*) AS pairs FROM t GROUP BY cycle",
    "w_pairs_above": f"WITH {factors(LINE_CELLS, LINE, 4)}, p AS (SELECT u.cycle, u.extent AS u_extent, v.extent AS v_extent, {score(4)} AS s FROM f u JOIN f v ON u.cycle = v.cycle) SELECT cycle, u_extent, v_extent, round(s, 6) AS score FROM p WHERE s >= 0.0100003",
    "w_kmedoids_round1": KMEDOIDS1,
    "w_kmeans_round1": KMEANS1,
    "w_row_distance": f"WITH w AS ({wide(LINE_CELLS, LINE)}) SELECT u.cycle, u.lun, u.extent AS u_extent, v.extent AS v_extent, round(1 / (1 + sqrt({' + '.join(f'power(u.w{i} - v.w{i}, 2)' for i in range(4))})), 6) AS sim FROM w u JOIN w v ON u.cycle = v.cycle AND u.lun = v.lun",
    "w_cycle_density": f"WITH {unified_cycles(LINE_CELLS, LINE)} SELECT i AS cycle, round(sum(sim), 6) AS density FROM ({_BOTH}) GROUP BY i",
    "w_temporal_round1": TEMPORAL_ROUND1,
    "w_predict_next": PREDICT,
    "w_quality_fixed": QUALITY_FIXED,
    "w_quality_cycles_fixed": stacked({k: cycle_quality(*TRACES[k]) for k in ("orders", "events")}),
    "w_cycle_attributes": stacked({k: cycle_attributes(TRACES[k][0]) for k in ("orders", "events")}),
    "w_efficiency": f"SELECT cycle, extents, l, (l - 1) * x * x * x AS plain, (ceil(log2(l + 1)) + 1) * x * x * x AS accelerated FROM (SELECT cycle, count(DISTINCT (lun, extent)) AS extents, CAST(count(DISTINCT (lun, extent)) + 4 AS DOUBLE) AS x FROM ({LINE_CELLS}) GROUP BY cycle) CROSS JOIN (SELECT unnest(range(2, 33)) AS l)",
    "w_hot_population": both_hot(POPULATION),
    "w_hot_burstiness": both_hot(f', {_PER}, bh AS (SELECT win, pattern, n_cycles, count(*) AS extents FROM per GROUP BY ALL) SELECT win AS "window", pattern, n_cycles, extents, round(extents / sum(extents) OVER (PARTITION BY win, pattern), 6) AS share FROM bh'),
    "w_duration_share": duration((15, 30, 75, 450)),
    "w_longest_run": f"WITH {hot('lineitem')}, g AS (SELECT *, cycle - row_number() OVER (PARTITION BY win, pattern, lun, extent ORDER BY cycle) AS g FROM hot), r AS (SELECT win, pattern, lun, extent, g, count(*) AS n FROM g GROUP BY ALL), x AS (SELECT win, pattern, lun, extent, max(n) AS run FROM r GROUP BY ALL) SELECT pattern, run, count(*) AS extents FROM x GROUP BY ALL",
    "w_hot_overlap": both_hot(""", d AS (SELECT DISTINCT win, pattern, lun, extent FROM hot), n AS (SELECT pattern, win, count(*) AS k FROM d GROUP BY ALL),
        o AS (SELECT a.pattern, a.win, count(*) AS common FROM d a JOIN d b ON a.pattern = b.pattern AND a.lun = b.lun AND a.extent = b.extent AND b.win = a.win + 1 GROUP BY ALL)
        SELECT a.pattern, a.win AS "window", coalesce(common, 0) AS common, a.k + b.k - coalesce(common, 0) AS either, round(coalesce(common, 0) / (a.k + b.k - coalesce(common, 0)), 6) AS overlap FROM n a JOIN n b ON a.pattern = b.pattern AND b.win = a.win + 1 LEFT JOIN o ON o.pattern = a.pattern AND o.win = a.win"""),
    "w_hot_stability": both_hot(f', pp AS ({POPULATION.replace("round(", "(").replace(", 6) AS pct", ") AS pct")}) SELECT pattern, round(avg(pct), 6) AS mean, round(stddev_pop(pct) / avg(pct), 6) AS cv FROM pp GROUP BY pattern'),
    "w_hot_moves": stacked({k: f"WITH {temps(c)}, z AS (SELECT min(cycle) AS a, max(cycle) AS b FROM t), x AS (SELECT pattern, lun, extent, cycle, temp AS f, NULL AS g FROM t UNION ALL SELECT pattern, lun, extent, cycle - 1, NULL, temp FROM t), y AS (SELECT pattern, lun, extent, cycle, coalesce(max(f), 'idle') AS from_temp, coalesce(max(g), 'idle') AS to_temp FROM x GROUP BY ALL) SELECT pattern, from_temp, to_temp, count(*) AS n FROM y, z WHERE cycle >= a AND cycle < b GROUP BY ALL" for k, (c, _) in HOT.items()}),
    "w_hot_drift": stacked({k: f"WITH {temps(c)}, m AS (SELECT cycle, lun, pattern, sum(extent * cnt) / sum(cnt) AS centre FROM t WHERE temp = 'hot' GROUP BY ALL) SELECT cycle, lun, pattern, round(centre, 6) AS centre, round(centre - lag(centre) OVER (PARTITION BY lun, pattern ORDER BY cycle), 6) AS shift FROM m" for k, (c, _) in HOT.items()}),
    "w_temperature_fixed": TEMPERATURE_FIXED,
    "w_hot_skew": both_hot(", e AS (SELECT pattern, lun, extent, CAST(count(*) AS DOUBLE) AS k FROM hot GROUP BY ALL), m AS (SELECT pattern, k - avg(k) OVER (PARTITION BY pattern) AS d FROM e) SELECT pattern, CASE WHEN avg(d * d) > 1e-18 THEN round(avg(d * d * d) / power(avg(d * d), 1.5), 5) END AS skew FROM m GROUP BY pattern"),
    "w_temperature_binned": f"WITH c AS ({LINE_CELLS}) SELECT pattern, CASE WHEN cnt >= 200 THEN 'hot' WHEN cnt < 10 THEN 'cold' ELSE 'warm' END AS temp, count(*) AS cells FROM c GROUP BY ALL",
    "w_placement": f"""WITH {hot('events')}, {_PER}, pp AS ({POPULATION.replace("round(", "(").replace(", 6) AS pct", ") AS pct")}), m AS (SELECT pattern, avg(pct) AS pct FROM pp GROUP BY pattern),
        s AS (SELECT pattern, avg(CASE WHEN n_cycles * 15 > 30 THEN 1.0 ELSE 0.0 END) AS share FROM per GROUP BY pattern)
        SELECT pattern, round(pct, 6) AS pct, round(coalesce(share, 0), 6) AS share, CASE WHEN pct <= 20 AND coalesce(share, 0) >= 0.5 THEN 'tier' WHEN 1 - coalesce(share, 0) >= 0.7 AND pattern IN ('view', 'click') THEN 'prefetch'
          WHEN pct > 20 AND coalesce(share, 0) >= 0.5 THEN 'wide fast tier' WHEN 1 - coalesce(share, 0) >= 0.7 THEN 'cache' ELSE 'cache and tier' END AS advice FROM m LEFT JOIN s USING (pattern)""",
    "w_device_plan": f"WITH {temps(LINE_CELLS)}, h AS (SELECT lun, extent, sum(CASE WHEN temp = 'hot' THEN cnt ELSE 0 END) AS heat FROM t GROUP BY ALL), r AS (SELECT *, row_number() OVER (ORDER BY round(heat, 9) DESC, lun, extent) AS r FROM h) SELECT lun, extent, round(heat, 6) AS heat, CASE WHEN r <= greatest(1, n // 10) AND heat > 0 THEN 'fast' ELSE 'slow' END AS device FROM r, nn",
    "w_colocation": f"WITH c AS ({ORDER_CELLS}), k AS (SELECT DISTINCT cycle, lun, extent, (extent + cycle) % 3 AS cluster FROM c) SELECT a.lun AS u_lun, a.extent AS u_extent, b.lun AS v_lun, b.extent AS v_extent, count(*) AS support FROM k a JOIN k b ON a.cycle = b.cycle AND a.cluster = b.cluster AND (a.lun < b.lun OR (a.lun = b.lun AND a.extent < b.extent)) GROUP BY ALL HAVING count(*) >= 20",
    "w_idle_slots": f"WITH c AS ({event_cells(QUARTER_HOUR)}), z AS (SELECT min(cycle) AS a, max(cycle) AS b FROM c), g AS (SELECT lun, unnest(range(a, b + 1)) AS cycle FROM (SELECT DISTINCT lun FROM c), z), q AS (SELECT g.* FROM g ANTI JOIN c ON c.lun = g.lun AND c.cycle = g.cycle), m AS (SELECT *, cycle - row_number() OVER (PARTITION BY lun ORDER BY cycle) AS k FROM q) SELECT lun, min(cycle) AS start, count(*) AS cycles FROM m GROUP BY lun, k HAVING count(*) >= 4",
    "w_weekend_split": f"WITH c AS ({event_cells(DAY)}) SELECT CASE WHEN dayofweek(DATE '1970-01-01' + CAST(cycle AS INT)) IN (0, 6) THEN 'weekend' ELSE 'workday' END AS day_class, pattern, count(*) AS cells, round(avg(cnt), 6) AS mean FROM c GROUP BY ALL",
    "w_bins_width": f"WITH c AS ({LINE_CELLS}), e AS (SELECT pattern, min(cnt) AS a, max(cnt) AS b FROM c GROUP BY pattern) SELECT pattern, CAST(CASE WHEN b > a THEN least(floor((cnt - a) * 8 / (b - a)), 7) ELSE 0 END AS BIGINT) AS bin, count(*) AS n FROM c JOIN e USING (pattern) GROUP BY ALL",
    "w_bins_frequency": f"WITH c AS ({LINE_CELLS}), t AS (SELECT pattern, ntile(8) OVER (PARTITION BY pattern ORDER BY cnt, cycle, lun, extent) - 1 AS bin FROM c) SELECT pattern, bin, count(*) AS n FROM t GROUP BY ALL",
    "w_bins_fixed": f"WITH c AS ({LINE_CELLS}) SELECT pattern, CAST(CASE {' '.join(f'WHEN cnt >= {e} THEN {i}' for i, e in reversed(list(enumerate((0, 1, 2, 5, 10, 25, 50, 100, 200, 400, 700, 1001)))))} END AS BIGINT) AS bin, count(*) AS n FROM c GROUP BY ALL",
    "w_flags": f"WITH w AS ({wide(LINE_CELLS, LINE)}) SELECT {', '.join(f'w{i} >= 50 AS frequent_{i}' for i in range(4))}, count(*) AS extents FROM w GROUP BY ALL",
    "w_binned_graph": f"WITH c AS ({LINE_CELLS}) SELECT pattern || '#' || CAST(CASE {' '.join(f'WHEN cnt >= {e} THEN {i}' for i, e in reversed(list(enumerate((0, 1, 2, 5, 10, 25, 50, 100, 200, 400, 700, 1001)))))} END AS VARCHAR) AS pattern, count(*) AS n, CAST(count(*) AS DOUBLE) AS cnt FROM c GROUP BY ALL",
    "w_correlation": f"WITH w AS ({wide(LINE_CELLS, LINE)}) " + " UNION ALL ".join(f"SELECT {i}::BIGINT AS i, {j}::BIGINT AS j, round(corr(w{i}, w{j}), 6) AS corr FROM w" for i in range(4) for j in range(i + 1, 4)),
    "w_mdr": "WITH d AS (SELECT doc_id, lang, source, CASE WHEN n_chars > 2000 THEN 'true' ELSE 'false' END AS long, toxic FROM documents JOIN labels USING (doc_id)), z AS (SELECT CAST(sum(toxic) AS DOUBLE) AS p, CAST(sum(1 - toxic) AS DOUBLE) AS q FROM d) " + " UNION ALL ".join(f"SELECT '{a} x {b}' AS factors, round((sum(CASE WHEN x * q >= y * p THEN x ELSE 0 END) / any_value(p) + sum(CASE WHEN x * q < y * p THEN y ELSE 0 END) / any_value(q)) / 2, 6) AS accuracy FROM (SELECT {a}, {b}, CAST(sum(toxic) AS DOUBLE) AS x, CAST(sum(1 - toxic) AS DOUBLE) AS y FROM d GROUP BY {a}, {b}), z" for a, b in (("lang", "source"), ("lang", "long"), ("source", "long"))),
    "w_attribute_similarity": f"WITH w AS ({wide(LINE_CELLS, LINE)}) SELECT u.cycle, u.lun, u.extent AS u_extent, v.extent AS v_extent, round(({' + '.join(f'CASE WHEN u.w{i} + v.w{i} > 0 THEN 1 - abs(u.w{i} - v.w{i}) / (u.w{i} + v.w{i}) ELSE 1 END' for i in range(4))}) / 4, 6) AS sim FROM w u JOIN w v ON u.cycle = v.cycle AND u.lun = v.lun",
    "w_row_similarity": f"WITH w AS ({wide(LINE_CELLS, LINE)}) SELECT u.cycle, u.lun, u.extent AS u_extent, v.extent AS v_extent, round(({' + '.join(f'u.w{i} * v.w{i}' for i in range(4))}) / sqrt(({' + '.join(f'u.w{i} * u.w{i}' for i in range(4))}) * ({' + '.join(f'v.w{i} * v.w{i}' for i in range(4))})), 6) AS sim FROM w u JOIN w v ON u.cycle = v.cycle AND u.lun = v.lun",
    "w_column_profile": each(lambda c, p: f"WITH w AS ({wide(c, p)}), x AS ({' UNION ALL '.join(f'''SELECT '{q}' AS pattern, w{i} AS v FROM w''' for i, q in enumerate(p))}) SELECT pattern, count(*) FILTER (WHERE v > 0) AS active, round(avg(v), 6) AS mean, round(var_pop(v), 6) AS variance, round(min(v), 6) AS low, round(max(v), 6) AS high, round(quantile_cont(v, 0.5), 6) AS median FROM x GROUP BY pattern"),
    "w_self_similarity": f"WITH c AS ({event_cells(QUARTER_HOUR)}), s AS (SELECT scale, CAST(floor(cycle / scale) AS BIGINT) AS slot, sum(cnt) AS v FROM c CROSS JOIN (SELECT unnest([1, 4, 16, 96]) AS scale) GROUP BY ALL) SELECT CAST(scale AS BIGINT) AS scale, count(*) AS slots, round(avg(v), 6) AS mean, round(var_pop(v), 6) AS variance FROM s GROUP BY scale",
    "w_rw_ratio": f"WITH c AS ({LINE_CELLS}) SELECT cycle, sum(CASE WHEN pattern IN ('RR', 'SR') THEN cnt ELSE 0 END) AS reads, sum(CASE WHEN pattern IN ('RW', 'SW') THEN cnt ELSE 0 END) AS writes, round(sum(CASE WHEN pattern IN ('RR', 'SR') THEN cnt ELSE 0 END) / nullif(sum(CASE WHEN pattern IN ('RW', 'SW') THEN cnt ELSE 0 END), 0), 6) AS ratio FROM c GROUP BY cycle",
    "w_dominant_pattern": each(lambda c, _: f"WITH c AS ({c}), g AS (SELECT cycle, pattern, sum(cnt) AS v FROM c GROUP BY ALL), r AS (SELECT *, sum(v) OVER (PARTITION BY cycle) AS whole, row_number() OVER (PARTITION BY cycle ORDER BY v DESC, pattern) AS r FROM g) SELECT cycle, pattern, round(v / whole, 6) AS share FROM r WHERE r = 1"),
    "w_histogram_cube": f"WITH c AS ({LINE_CELLS}), b AS (SELECT pattern, CAST(CASE {' '.join(f'WHEN cnt >= {e} THEN {i}' for i, e in reversed(list(enumerate((0, 1, 2, 5, 10, 25, 50, 100, 200, 400, 700, 1001)))))} END AS BIGINT) AS bin, cnt FROM c) SELECT pattern, bin, count(*) AS cells, sum(cnt) AS cnt, CAST(grouping(pattern, bin) AS BIGINT) AS level FROM b GROUP BY CUBE (pattern, bin)",
    "w_series_identity": SERIES,
    "w_repair": REPAIR,
    "w_parametric": CURVE + " SELECT gamma, round(gap, 6) AS gap FROM curve",
    "w_parametric_optimum": CURVE + """, st AS (SELECT gamma, gap, lag(gap) OVER o AS p, lag(gamma) OVER o AS x, lead(gap) OVER o AS n, lead(gamma) OVER o AS y FROM curve WINDOW o AS (ORDER BY gamma))
        SELECT bool_and(p IS NULL OR gap < p) AS decreasing, bool_and(p IS NULL OR n IS NULL OR (n - gap) / (y - gamma) >= (gap - p) / (gamma - x) - 1e-9) AS convex, CAST(sum(CASE WHEN p > 0 AND gap <= 0 THEN 1 ELSE 0 END) AS BIGINT) AS roots,
          (SELECT round(max(f / g), 6) FROM fg) AS gamma, (SELECT pattern FROM fg ORDER BY f / g DESC LIMIT 1) AS pattern FROM st""",
    "w_stream_cells": event_cells(QUARTER_HOUR),
    "op_rollup_lun": f"WITH c AS ({event_cells(DAY)}) SELECT lun, pattern, sum(cnt) AS cnt, CAST(grouping(lun, pattern) AS BIGINT) AS level FROM c GROUP BY ROLLUP (lun, pattern)",
    "op_asof_temperature": "SELECT event_id, before FROM (SELECT event_id, event_type, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) WHERE event_type = 'purchase'",
    "op_range_join": "SELECT event_type, count(*) AS n FROM events WHERE hour(ts) >= 9 AND hour(ts) < 17 GROUP BY event_type",
    "op_interval_join": "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 12 HOURS WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    "op_semi_anti": "SELECT CASE WHEN EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) THEN 'with' ELSE 'without' END AS kind, c_mktsegment, count(*) AS n FROM customer GROUP BY ALL",
    "op_outer_cycles": f"WITH c AS ({ORDER_CELLS}) SELECT a.cnt IS NULL AS only_next, b.cnt IS NULL AS only_now, count(*) AS n, sum(a.cnt) AS cnt, sum(b.cnt) AS next FROM c a FULL JOIN c b ON b.cycle = a.cycle + 1 AND a.lun = b.lun AND a.extent = b.extent AND a.pattern = b.pattern GROUP BY ALL",
    "op_window_functions": f"WITH c AS (SELECT cycle, lun, sum(cnt) AS cnt FROM ({LINE_CELLS}) GROUP BY ALL) SELECT cycle, lun, cnt, row_number() OVER o AS rank, round(percent_rank() OVER o, 6) AS pr, lag(cnt) OVER b AS before, sum(cnt) OVER (b ROWS UNBOUNDED PRECEDING) AS running, round(avg(cnt) OVER (b RANGE BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS smooth FROM c WINDOW o AS (PARTITION BY cycle ORDER BY cnt DESC, lun), b AS (PARTITION BY lun ORDER BY cycle)",
    "op_set_operations": "WITH a AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'signup'), b AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'error') SELECT 'both' AS kind, user_id FROM a WHERE user_id IN (SELECT user_id FROM b) UNION ALL SELECT 'only_signup', user_id FROM a WHERE user_id NOT IN (SELECT user_id FROM b) UNION ALL SELECT 'either', user_id FROM (SELECT * FROM a UNION SELECT * FROM b)",
    "op_json_measure": "SELECT event_type, count(k) AS n, CAST(sum(k) AS BIGINT) AS k, max(k) AS top FROM (SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) GROUP BY event_type",
    "op_string_address": "SELECT s_suppkey, '0x' || lpad(lower(hex(s_suppkey)), 6, '0') AS address, s_suppkey AS back FROM supplier",
    "op_date_parts": "SELECT CAST(dayofweek(ts) + 1 AS BIGINT) AS weekday, CAST(hour(ts) AS BIGINT) AS hour, count(*) AS n, round(sum(value), 6) AS value FROM events GROUP BY ALL",
    "op_array_dot": "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS square, CAST(len(embedding) AS BIGINT) AS n FROM embeddings",
    "op_pages_hosts": "SELECT CAST(page_id % 4 AS BIGINT) AS cycle, regexp_extract(url, '://([^/?#]*)', 1) AS lun, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS pattern, CAST(count(*) AS DOUBLE) AS cnt FROM pages GROUP BY ALL",
    "op_conversation_turns": "SELECT CAST(turn AS BIGINT) AS cycle, role AS pattern, CAST(count(*) AS DOUBLE) AS cnt FROM conversations GROUP BY ALL",
    "op_conditional_counts": "SELECT event_type, count(*) FILTER (WHERE value > 50) AS large, count(*) AS n, round(stddev_pop(value), 6) AS spread, round(quantile_cont(value, 0.25), 6) AS q1 FROM events GROUP BY event_type",
    "op_sql_recursive": f"WITH c AS ({LINE_CELLS}) SELECT DISTINCT a.pattern AS p, b.pattern AS q, 1::BIGINT AS steps FROM c a JOIN c b USING (cycle, lun, extent)",
    "op_lateral_orders": "SELECT n_name, count(o_orderkey) AS n, max(o_totalprice) AS top FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN orders ON o_custkey = c_custkey GROUP BY n_name",
    "op_map_profile": "WITH p AS (SELECT CAST(user_id AS BIGINT) AS extent, event_type, CAST(count(*) AS DOUBLE) AS n FROM events GROUP BY ALL) SELECT extent, count(*) AS patterns, round(sum(n) FILTER (WHERE event_type = 'view') / sum(n), 6) AS view_share, coalesce(string_agg(event_type, ',' ORDER BY event_type) FILTER (WHERE n >= 2), '') AS often FROM p GROUP BY extent",
    "op_multisets": "SELECT 'except' AS kind, user_id, count(*) AS n FROM (SELECT user_id FROM events WHERE event_type = 'view' EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'click') GROUP BY ALL UNION ALL SELECT 'intersect', user_id, count(*) FROM (SELECT user_id FROM events WHERE event_type = 'view' INTERSECT ALL SELECT user_id FROM events WHERE event_type = 'click') GROUP BY ALL",
    "op_window_more": "SELECT event_id, round(cume_dist() OVER (PARTITION BY event_type ORDER BY value), 6) AS cd, nth_value(event_id, 3) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS day FROM events",
    "op_json_parts": "WITH k AS (SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) SELECT event_type, CAST(sum(k) AS BIGINT) AS k, CAST(sum(k) AS BIGINT) AS k_variant, CAST(sum(k) AS BIGINT) AS k_back FROM k GROUP BY event_type",
    "op_active_months": f"WITH s AS (SELECT extent, min(cycle) AS a, max(cycle) AS b FROM ({LINE_CELLS}) GROUP BY extent) SELECT cycle, count(*) AS extents FROM (SELECT unnest(range(a, b + 1)) AS cycle FROM s) GROUP BY cycle",
    "op_cogroup_volumes": f"SELECT coalesce(a.lun, b.lun) AS lun, coalesce(a.n, 0) AS lines, coalesce(b.n, 0) AS orders, coalesce(a.s, 0) + coalesce(b.s, 0) AS cnt FROM (SELECT lun, count(*) AS n, sum(cnt) AS s FROM ({LINE_CELLS}) GROUP BY lun) a FULL JOIN (SELECT lun, count(*) AS n, sum(cnt) AS s FROM ({ORDER_CELLS}) GROUP BY lun) b ON a.lun = b.lun",
    "op_join_hints": "SELECT hint, c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey CROSS JOIN (SELECT unnest(['broadcast', 'merge', 'shuffle_hash']) AS hint) GROUP BY ALL",
    "op_sketches": "SELECT event_type, count(DISTINCT user_id) AS n, true AS near FROM events GROUP BY event_type",
    "op_filters": "WITH e AS (SELECT event_type, CASE WHEN event_id % 3 > 0 THEN event_id % 2 END AS odd FROM events) SELECT event_type, odd, count(*) AS n FROM e WHERE regexp_matches(event_type, '^(c|p).*') AND event_type IN ('click', 'purchase', 'view') AND odd IS DISTINCT FROM 1 GROUP BY ALL",
}
