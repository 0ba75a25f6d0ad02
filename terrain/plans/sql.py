"""SQL texts that queries are compared with, put together from named steps (DuckDB)."""

from __future__ import annotations

STEPS: dict[str, str] = {}


def step(name: str, text: str) -> None:
    STEPS[name] = text.strip()


def sql(steps: str, final: str, **more: str) -> str:
    """WITH the named steps (space-separated, in order), then those in `more`, then the final SELECT."""
    named = [(n, STEPS[n]) for n in steps.split()] + list(more.items())
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({t})" for n, t in named) + f"\n{final}"


N = 82
MONTH = "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1"


def _panel(name: str, key: str) -> None:
    step(f"{name}_m", f"SELECT {key}::BIGINT AS loc, {MONTH} AS t, sum(l_quantity) AS x FROM lineitem WHERE {MONTH} BETWEEN 0 AND {N - 1} GROUP BY 1, 2")
    step(name, f"SELECT k.loc, g.t, coalesce(m.x, 0.0) AS x FROM (SELECT DISTINCT loc FROM {name}_m) k CROSS JOIN (SELECT unnest(range(0, {N}))::INT AS t) g LEFT JOIN {name}_m m ON m.loc = k.loc AND m.t = g.t")


_panel("p", "l_partkey")
_panel("s", "l_suppkey")


def detrended(source: str) -> str:
    return f"SELECT loc, t, x, x - (regr_intercept(x, t) OVER w + regr_slope(x, t) OVER w * t) AS e FROM {source} WINDOW w AS (PARTITION BY loc)"


def averaged(source: str, width: int = 12, align: str = "trailing") -> str:
    lead = {"trailing": 0, "leading": width - 1, "centered": (width - 1) // 2, "centered2x": width // 2}[align]

    def mean(first: int, last: int) -> str:
        side = lambda i: f"{-i} PRECEDING" if i < 0 else f"{i} FOLLOWING"
        w = f"OVER (PARTITION BY loc ORDER BY t ROWS BETWEEN {side(first)} AND {side(last)})"
        return f"CASE WHEN count(e) {w} = {last - first + 1} THEN avg(e) {w} END"

    value = f"({mean(lead - width, lead - 1)} + {mean(lead - width + 1, lead)}) / 2" if align == "centered2x" else mean(lead - width + 1, lead)
    return f"SELECT loc, t, x, {value} AS ma FROM {source}"


def over_own(source: str, x: str) -> str:
    """z of a column over its series."""
    return f"SELECT *, ({x} - avg({x}) OVER w) / CASE WHEN stddev_samp({x}) OVER w > 1e-9 THEN stddev_samp({x}) OVER w END AS z FROM {source} WINDOW w AS (PARTITION BY loc)"


for _n in "ps":
    step(f"{_n}_e", detrended(_n))
    step(f"{_n}_ma", averaged(f"{_n}_e"))
    step(f"{_n}_z", over_own(f"{_n}_ma", "ma"))
    step(
        f"{_n}_crit",
        f"SELECT loc, -min(worst) AS theta_star FROM (SELECT loc, CASE WHEN count(z) OVER w = 12 THEN max(z) OVER w END AS worst FROM {_n}_z WINDOW w AS (PARTITION BY loc ORDER BY t ROWS BETWEEN 11 PRECEDING AND CURRENT ROW)) GROUP BY loc",
    )


def runs(source: str, theta: float, least: int = 12) -> str:
    return f"""SELECT loc, row_number() OVER (PARTITION BY loc ORDER BY t_start)::INT AS event_no, t_start, t_end, months, depth FROM (
  SELECT loc, min(t)::INT AS t_start, max(t)::INT AS t_end, count(*)::INT AS months, min(z) AS depth
  FROM (SELECT loc, t, z, t - row_number() OVER (PARTITION BY loc ORDER BY t) AS island FROM {source} WHERE z < -{theta}) GROUP BY loc, island HAVING count(*) >= {least})"""


EVENT = "loc, event_no, t_start, t_end, months, round(depth, 4) + 0.0 AS depth"
step("p_events", runs("p_z", 1.0))


def interleaved(row: str, col: str, bits: int = 20) -> str:
    return "(" + " + ".join(f"((({row} >> {b}) & 1) << {2 * b + 1}) + ((({col} >> {b}) & 1) << {2 * b})" for b in range(bits)) + ")"


SIDES, SAMPLES, CLUSTERS, STRIDES = (4, 16, 64), (5, 25, 100), (5, 5, 10), (2, 3, 6)
step("locs", "SELECT DISTINCT loc FROM p")
step("boxes", " UNION ALL ".join(f"SELECT {lv} AS level, {interleaved(f'((loc // 64) // {s})', f'((loc % 64) // {s})', 12)} AS box_id, loc FROM locs" for lv, s in enumerate(SIDES, 1)))


def by_level(values: tuple) -> str:
    return "(CASE level " + " ".join(f"WHEN {i} THEN {v}" for i, v in enumerate(values, 1)) + " END)"


def lloyd_steps(name: str, points: str, k: str, rounds: int = 5, group: str = "level, box_id", ident: str = "loc", dim: str = "t", first: str | None = None) -> dict[str, str]:
    """k-means as unrolled steps over points (group, ident, dim, x): the first k by ident (or `first`) begin, ties go to the lowest cluster, an
    empty cluster keeps its centroid. The last step, `name`, has group, ident, cluster, d."""
    g, i = group, ident
    out = {f"{name}_c0": f"SELECT {g}, r AS cluster, {dim}, x AS mu FROM (SELECT *, dense_rank() OVER (PARTITION BY {g} ORDER BY {first or i}) - 1 AS r FROM {points}) WHERE r < {k}"}
    for n in range(rounds + 1):
        d = f"SELECT {g}, {i}, cluster, round(sum((x - mu) * (x - mu)), 6) AS d FROM {points} JOIN {name}_c{n} USING ({g}, {dim}) GROUP BY {g}, {i}, cluster"
        last = n == rounds
        out[name if last else f"{name}_a{n}"] = f"SELECT {g}, {i}, cluster, d FROM ({d}) QUALIFY row_number() OVER (PARTITION BY {g}, {i} ORDER BY d, cluster) = 1"
        if not last:
            out[f"{name}_c{n + 1}"] = f"SELECT {g}, cluster, {dim}, coalesce(m.mu, c.mu) AS mu FROM {name}_c{n} c LEFT JOIN (SELECT {g}, cluster, {dim}, avg(x) AS mu FROM {name}_a{n} JOIN {points} USING ({g}, {i}) GROUP BY {g}, cluster, {dim}) m USING ({g}, cluster, {dim})"
    return out


step("pts", "SELECT level, box_id, loc, t, x FROM boxes JOIN p USING (loc)")
KMEANS = lloyd_steps("km", "pts", by_level(CLUSTERS))
for _n, _t in KMEANS.items():
    step(_n, _t)
KM = "p_m p locs boxes pts " + " ".join(KMEANS)
step("kmd", "SELECT level, box_id, loc, cluster, round(sqrt(d), 3) AS dist, count(*) OVER (PARTITION BY level, box_id) AS m FROM km")


def sampled(strategy: str, source: str = "kmd", seed: int = 42, samples: tuple = SAMPLES, clusters: tuple = CLUSTERS) -> str:
    n, k, s = by_level(samples), by_level(clusters), by_level(STRIDES)
    hashed = f"md5('{seed}:' || loc::VARCHAR), loc"
    order = {"closest": "dist, loc", "farthest": "dist DESC, loc", "random": hashed, "uniform": hashed, "lattice": "loc"}[strategy]
    part = "level, box_id" + (", cluster" if strategy in ("closest", "farthest", "random") else "")
    where = {"uniform": f"pick <= {n}", "lattice": f"(loc // 64) % {s} = 0 AND (loc % 64) % {s} = 0"}.get(strategy, f"m <= {n} OR pick <= ceil({n}::DOUBLE / {k})")
    return f"SELECT level, box_id, loc, cluster, dist, pick FROM (SELECT *, row_number() OVER (PARTITION BY {part} ORDER BY {order})::INT AS pick FROM {source}) WHERE {where}"


for _n in ("closest", "farthest", "random", "uniform", "lattice"):
    step(f"pick_{_n}", sampled(_n))
CRIT = "p_e p_ma p_z p_crit"


def loss(samples: str, crit: str = "p_crit", theta: float = 1.0, boxes: str = "boxes") -> str:
    return f"""SELECT level, box_id, n_all, coalesce(n_sampled, 0) AS n_sampled FROM
  (SELECT level, box_id, count(*) AS n_all FROM {boxes} JOIN {crit} USING (loc) WHERE theta_star > {theta} GROUP BY 1, 2)
  LEFT JOIN (SELECT level, box_id, count(*) AS n_sampled FROM {samples} JOIN {crit} USING (loc) WHERE theta_star > {theta} GROUP BY 1, 2) USING (level, box_id)"""


LOSS = "SELECT level, count(*) AS boxes, round(avg((n_all - n_sampled) / n_all::DOUBLE), 6) AS loss_mean, round(sum((n_all - n_sampled) / n_all::DOUBLE), 6) AS loss_sum, round(sum(n_all - n_sampled) / sum(n_all)::DOUBLE, 6) AS loss_micro FROM counts GROUP BY level"

_PHASE = "(100 + 20 * sin(2 * pi() * t / 12 + (loc // 64) // 8) + 0.1 * x)"
_KIND = "CASE WHEN (loc * 7919) % 97 < {r} THEN CASE loc % 3 WHEN 0 THEN 'long' WHEN 1 THEN 'short' ELSE 'step' END ELSE 'clean' END"


def planted(r: int) -> str:
    kind, start = _KIND.format(r=r), "(30 + loc % 24)"
    return f"SELECT loc, t, {_PHASE} * CASE WHEN k = 'long' AND t >= {start} AND t < {start} + 18 THEN 0.4 WHEN k = 'short' AND t >= {start} AND t < {start} + 3 THEN 0.2 WHEN k = 'step' AND t >= {start} THEN 0.5 ELSE 1.0 END AS x FROM (SELECT *, {kind} AS k FROM p)"


for _r in (2, 10):
    step(f"pl{_r}", planted(_r))
    step(f"pl{_r}_truth", f"SELECT *, CASE kind WHEN 'long' THEN start + 17 WHEN 'short' THEN start + 2 ELSE {N - 1} END AS stop FROM (SELECT DISTINCT loc, {_KIND.format(r=_r)} AS kind, (30 + loc % 24)::INT AS start FROM p)")
    step(f"pl{_r}_ma", averaged(f"({detrended(f'pl{_r}')})"))
    step(f"pl{_r}_z", f"SELECT *, ma / avg(x) OVER (PARTITION BY loc) AS z FROM pl{_r}_ma")
    step(f"pl{_r}_crit", f"SELECT loc, -min(worst) AS theta_star FROM (SELECT loc, CASE WHEN count(z) OVER w = 12 THEN max(z) OVER w END AS worst FROM pl{_r}_z WINDOW w AS (PARTITION BY loc ORDER BY t ROWS BETWEEN 11 PRECEDING AND CURRENT ROW)) GROUP BY loc")
step("blk", f"SELECT loc, t, {_PHASE} * CASE WHEN loc // 64 BETWEEN 0 AND 3 AND loc % 64 BETWEEN 20 AND 23 AND t BETWEEN 40 AND 42 THEN 0.2 ELSE 1.0 END AS x FROM p")


def walk_steps(source: str, rounds: int = 20, damping: float = 0.15, kind: str = "rbf", embed: int = 1, other: str | None = None, bandwidth: str | float = "std", self_loops: bool = False, name: str = "rw") -> dict[str, str]:
    """Steps from (loc, t, x) to `name` (loc, t, c, z). `other` is a second channel, whose kernel is multiplied in."""
    n = N - embed + 1

    def similar(src: str) -> str:
        if embed == 1:
            d = f"SELECT a.loc, a.t AS i, b.t AS j, abs(a.x - b.x) AS d FROM {src} a JOIN {src} b ON a.loc = b.loc"
        else:
            lag = " UNION ALL ".join(f"SELECT loc, t - {k} AS t, {k} AS k, x FROM {src} WHERE t - {k} BETWEEN 0 AND {n - 1}" for k in range(embed))
            d = f"SELECT a.loc, a.t AS i, b.t AS j, sqrt(sum((a.x - b.x) * (a.x - b.x))) AS d FROM ({lag}) a JOIN ({lag}) b ON a.loc = b.loc AND a.k = b.k GROUP BY 1, 2, 3"
        h = {"std": f"SELECT loc, stddev_samp(x) * sqrt({embed}) AS h FROM {src} GROUP BY loc", "median": f"SELECT loc, median(d) AS h FROM ({d}) GROUP BY loc"}.get(bandwidth, f"SELECT DISTINCT loc, {bandwidth}::DOUBLE AS h FROM {src}")
        f = {"rbf": "exp(-(d / h) * (d / h) / 2)", "laplacian": "exp(-d / h)", "inverse": "1 / (1 + d / h)"}[kind]
        return f"SELECT loc, i, j, CASE WHEN {'false' if self_loops else 'i = j'} OR h < 1e-9 THEN 0.0 ELSE {f} END AS k FROM ({d}) JOIN ({h}) USING (loc)"

    out = {f"{name}_k": similar(source) if other is None else f"SELECT loc, i, j, a.k * b.k AS k FROM ({similar(source)}) a JOIN ({similar(other)}) b USING (loc, i, j)"}
    out[f"{name}_s"] = f"SELECT loc, i, j, k, CASE WHEN sum(k) OVER w > 0 THEN k / sum(k) OVER w ELSE 1.0 / {n} END AS s FROM {name}_k WINDOW w AS (PARTITION BY loc, j)"
    out[f"{name}_c0"] = f"SELECT DISTINCT loc, i AS t, 1.0 / {n} AS c FROM {name}_s"
    for r in range(rounds):
        out[f"{name}_c{r + 1}"] = f"SELECT e.loc, e.i AS t, {damping} / {n} + (1 - {damping}) * sum(e.s * c.c) AS c FROM {name}_s e JOIN {name}_c{r} c ON e.loc = c.loc AND e.j = c.t GROUP BY 1, 2"
    out[name] = f"SELECT loc, t, c, (c - avg(c) OVER w) / CASE WHEN stddev_samp(c) OVER w > 1e-12 THEN stddev_samp(c) OVER w END AS z FROM {name}_c{rounds} WINDOW w AS (PARTITION BY loc)"
    return out


def numbered(source: str, gap: int = 0) -> str:
    """Neighbouring points of one location as events."""
    return f"""SELECT loc, event_no::INT AS event_no, min(t)::INT AS t_start, max(t)::INT AS t_end, count(*)::INT AS months, min(z) AS depth FROM (
  SELECT loc, t, z, sum(new) OVER (PARTITION BY loc ORDER BY t) AS event_no FROM (SELECT loc, t, z, CASE WHEN t - lag(t) OVER (PARTITION BY loc ORDER BY t) <= {gap + 1} THEN 0 ELSE 1 END AS new FROM {source})) GROUP BY loc, event_no"""


step("chan", f"SELECT l_partkey::BIGINT AS loc, {MONTH} AS t, sum(l_quantity) AS q, avg(l_discount) AS disc, avg(l_tax) AS tax FROM lineitem WHERE {MONTH} BETWEEN 0 AND {N - 1} GROUP BY 1, 2")
step(
    "feat",
    "SELECT loc, event_no, "
    + ", ".join(f"coalesce(sum(CASE WHEN t BETWEEN t_start AND t_end THEN {c} END), 0) / (t_end - t_start + 1) AS f{i}" for i, c in enumerate(("q", "disc", "tax")))
    + ", "
    + ", ".join(f"coalesce(sum(CASE WHEN t > t_end AND t <= least(t_end + 12, {N - 1}) THEN {c} END), 0) / greatest(least(t_end + 12, {N - 1}) - t_end, 1) AS f{i + 3}" for i, c in enumerate(("q", "disc", "tax")))
    + " FROM p_events LEFT JOIN chan USING (loc) GROUP BY loc, event_no, t_start, t_end",
)
step("fpts", "SELECT 0 AS g, loc * 1000 + event_no AS id, dim, round((x - avg(x) OVER w) / CASE WHEN stddev_samp(x) OVER w > 0 THEN stddev_samp(x) OVER w ELSE 1.0 END, 9) AS x FROM (UNPIVOT feat ON f0, f1, f2, f3, f4, f5 INTO NAME dim VALUE x) WINDOW w AS (PARTITION BY dim)")
FKM = lloyd_steps("fkm", "fpts", "20", group="g", ident="id", dim="dim")
for _n, _t in FKM.items():
    step(_n, _t)
FEATURES = f"p_m p {CRIT} p_events chan feat"
EVENT_CLUSTERS = f"{FEATURES} fpts " + " ".join(FKM)
step("fcl", "SELECT id // 1000 AS loc, (id % 1000)::INT AS event_no, cluster::INT AS cluster FROM fkm")
step("cat", "SELECT * FROM (VALUES ('block fire', 1, 21, 40), ('edge of the block', 3, 23, 40), ('never happened', 2, 50, 60)) v(name, r0, c0, t0)")
