"""DuckDB SQL for the clustering baselines: eigenvectors by repeated squaring, warping paths by recursion, medoids, features."""

from __future__ import annotations

from . import series_sql as Q

_INF = "'Infinity'::DOUBLE"


def leading(source: str, name: str, rounds: int = 18) -> str:
    """name(cluster, channel, v): the unit leading eigenvector of each symmetric matrix of source(cluster, channel, m), from
    m to the power 2^rounds; its largest component is positive."""
    return f"""
sq_{name} AS (SELECT cluster, channel, 0 AS n, m FROM {source} UNION ALL
  SELECT cluster, channel, n + 1, list_transform(q, lambda r: list_transform(q, lambda c: list_dot_product(r, c)))
  FROM (SELECT cluster, channel, n, list_transform(m, lambda r: list_transform(r, lambda x: x / s)) AS q FROM (SELECT *, list_sum(list_transform(range(1, len(m) + 1), lambda i: m[i][i])) AS s FROM sq_{name}) WHERE n < {rounds} AND s > 0)),
di_{name} AS MATERIALIZED (SELECT cluster, channel, m, list_transform(range(1, len(m) + 1), lambda i: m[i][i]) AS d FROM (SELECT * FROM sq_{name} QUALIFY row_number() OVER (PARTITION BY cluster, channel ORDER BY n DESC) = 1)),
ro_{name} AS MATERIALIZED (SELECT cluster, channel, m[list_position(d, list_max(d))] AS r FROM di_{name}),
{name} AS MATERIALIZED (SELECT cluster, channel, list_transform(r, lambda x: x / sqrt(list_dot_product(r, r))) AS v FROM ro_{name})"""


def matrices(rows: str, name: str) -> str:
    """name(cluster, channel, m, total): scatter matrix and sum of rows(series_id, cluster, channel, t, value)."""
    return f"""
ij_{name} AS MATERIALIZED (SELECT a.cluster, a.channel, a.t AS i, b.t AS j, sum(a.value * b.value) AS s FROM {rows} a JOIN {rows} b ON a.series_id = b.series_id AND a.channel = b.channel GROUP BY ALL),
li_{name} AS MATERIALIZED (SELECT cluster, channel, i, list(s ORDER BY j) AS r FROM ij_{name} GROUP BY ALL),
to_{name} AS MATERIALIZED (SELECT cluster, channel, list(s ORDER BY t) AS total FROM (SELECT cluster, channel, t, sum(value) AS s FROM {rows} GROUP BY ALL) GROUP BY ALL),
{name} AS MATERIALIZED (SELECT l.cluster, l.channel, list(l.r ORDER BY l.i) AS m, any_value(t.total) AS total FROM li_{name} l JOIN to_{name} t ON t.cluster = l.cluster AND t.channel = l.channel GROUP BY l.cluster, l.channel)"""


def eigen_centroid(assigned: str, name: str, source: str = "z") -> str:
    """name(series_id = cluster, channel, t, value): z-scored leading eigenvectors of the members' scatter per channel."""
    return f"""{Q.members(assigned, f'me_{name}', 'split', source)}, {matrices(f'me_{name}', f'mx_{name}')}, {leading(f'mx_{name}', f'ev_{name}')},
sg_{name} AS MATERIALIZED (SELECT e.cluster, e.channel, e.v, list_avg(e.v) AS a, list_aggregate(e.v, 'stddev_pop') AS s, CASE WHEN abs(list_dot_product(e.v, x.total)) > 1e-9 * sqrt(list_dot_product(x.total, x.total)) THEN sign(list_dot_product(e.v, x.total)) ELSE 1 END AS g FROM ev_{name} e JOIN mx_{name} x USING (cluster, channel)),
{name} AS MATERIALIZED (SELECT cluster AS series_id, channel, t::INTEGER AS t, CASE WHEN s > 1e-12 THEN g * (v[t + 1] - a) / s ELSE 0.0 END AS value FROM sg_{name}, range(len(v)) q(t))"""


def spectral_centroid(assigned: str, name: str, source: str = "z") -> str:
    """The same of unit members that are not centred, scaled by the root of the matrix' trace."""
    return f"""{Q.members(assigned, f'me_{name}', 'none', source)},
ut_{name} AS MATERIALIZED (SELECT series_id, cluster, channel, t, v / sqrt(greatest(sum(v * v) OVER (PARTITION BY series_id), 1e-12)) AS value FROM sh_me_{name}), {matrices(f'ut_{name}', f'mx_{name}')}, {leading(f'mx_{name}', f'ev_{name}')},
{name} AS MATERIALIZED (SELECT e.cluster AS series_id, e.channel, q.t::INTEGER AS t, e.v[q.t + 1] * sqrt(list_sum(list_transform(range(1, len(x.m) + 1), lambda i: x.m[i][i]))) * CASE WHEN abs(list_dot_product(e.v, x.total)) > 1e-9 * sqrt(list_dot_product(x.total, x.total)) THEN sign(list_dot_product(e.v, x.total)) ELSE 1 END AS value FROM ev_{name} e JOIN mx_{name} x USING (cluster, channel), range(len(e.v)) q(t))"""


def spectral_assign(centroids: str, name: str, source: str = "z") -> str:
    """name(series_id, cluster, channel, shift, dist): by the largest squared correlation."""
    return f"""
na_{name} AS MATERIALIZED (SELECT series_id, sqrt(sum(value * value)) AS n FROM {centroids} GROUP BY 1), nb_{name} AS MATERIALIZED (SELECT series_id, sqrt(sum(value * value)) AS n FROM {source} GROUP BY 1),
cc_{name} AS MATERIALIZED (SELECT x.series_id AS id_a, y.series_id AS id_b, x.t - y.t AS w, sum(x.value * y.value) AS s FROM {centroids} x JOIN {source} y ON x.channel = y.channel GROUP BY ALL),
sc_{name} AS MATERIALIZED (SELECT id_a, id_b, CASE WHEN a.n * b.n > 0 THEN w ELSE 0 END AS w, CASE WHEN a.n * b.n > 0 THEN round((s / (a.n * b.n)) * (s / (a.n * b.n)), 9) ELSE 0.0 END AS score FROM cc_{name} c JOIN na_{name} a ON a.series_id = c.id_a JOIN nb_{name} b ON b.series_id = c.id_b),
be_{name} AS MATERIALIZED (SELECT id_a, id_b, w, round(sqrt(greatest(0.0, 1 - score)), 9) AS dist FROM sc_{name} QUALIFY row_number() OVER (PARTITION BY id_a, id_b ORDER BY score DESC, abs(w), w DESC) = 1),
ow_{name} AS MATERIALIZED (SELECT * FROM be_{name} QUALIFY row_number() OVER (PARTITION BY id_b ORDER BY dist, id_a) = 1),
{name} AS MATERIALIZED (SELECT o.id_b AS series_id, o.id_a AS cluster, h.channel, o.w AS shift, o.dist FROM ow_{name} o, (SELECT DISTINCT channel FROM {source}) h)"""


def refined(k: int, rounds: int, update, assign, first: str | None = None) -> str:
    """CTEs up to c{rounds} and a{rounds}: update(assigned, centroids) and assign(centroids, assigned) by turns."""
    parts = [first or Q.start(k)]
    for r in range(1, rounds + 1):
        again = r > 1 or first  # centroids of clusters without members stay
        parts += [update(f"a{r - 1}", f"{'f' if again else 'c'}{r}"), *([kept(f"f{r}", f"c{r - 1}", f"c{r}")] if again else []), assign(f"c{r}", f"a{r}")]
    return ",".join(parts)


def assignment(rounds: int) -> str:
    return f"SELECT series_id, any_value(cluster)::INTEGER AS cluster, round(any_value(dist), 6) + 0.0 AS dist FROM a{rounds} GROUP BY series_id"


def kmeans(k: int, rounds: int, source: str = "z") -> str:
    """CTEs up to a{rounds}(series_id, cluster, dist), from a linear start."""
    parts = [f"a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % {k})::BIGINT AS cluster FROM {source})"]
    for r in range(1, rounds + 1):
        parts.append(f"""n{r} AS MATERIALIZED (SELECT a.cluster, s.channel, s.t, avg(s.value) AS value FROM {source} s JOIN a{r - 1} a USING (series_id) GROUP BY ALL),
c{r} AS MATERIALIZED (SELECT * FROM n{r}{f' UNION ALL SELECT * FROM c{r - 1} WHERE cluster NOT IN (SELECT cluster FROM n{r})' if r > 1 else ''}),
a{r} AS MATERIALIZED (SELECT series_id, cluster, dist FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY dist, cluster) AS k FROM (SELECT s.series_id, c.cluster, round(sqrt(sum((s.value - c.value) * (s.value - c.value))), 9) AS dist FROM {source} s JOIN c{r} c ON c.channel = s.channel AND c.t = s.t GROUP BY ALL)) WHERE k = 1)""")
    return ",".join(parts)


def common_pca(k: int, rounds: int, channels: int, length: int) -> str:
    """Two components per cluster, by deflation; the distance is the power outside their plane."""
    cells = range(1, channels + 1)
    parts = [f"""y AS MATERIALIZED (SELECT series_id, channel, t, value - avg(value) OVER (PARTITION BY series_id, channel) AS value FROM z),
gi AS MATERIALIZED (SELECT a.series_id, a.channel AS i, b.channel AS j, sum(a.value * b.value) / {length} AS s FROM y a JOIN y b ON a.series_id = b.series_id AND a.t = b.t GROUP BY ALL),
a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % {k})::BIGINT AS cluster FROM z)"""]
    for r in range(1, rounds + 1):
        parts.append(f"""
mi{r} AS MATERIALIZED (SELECT a.cluster, 0 AS channel, g.i, g.j, avg(g.s) AS s FROM gi g JOIN a{r - 1} a USING (series_id) GROUP BY ALL),
ml{r} AS MATERIALIZED (SELECT cluster, channel, list(r ORDER BY i) AS m FROM (SELECT cluster, channel, i, list(s ORDER BY j) AS r FROM mi{r} GROUP BY ALL) GROUP BY ALL), {leading(f'ml{r}', f'p{r}')},
md{r} AS MATERIALIZED (SELECT m.cluster, m.channel, list_transform(range(1, {channels + 1}), lambda i: list_transform(range(1, {channels + 1}), lambda j: m.m[i][j] - list_dot_product(m.m[i], p.v) * p.v[j])) AS m FROM ml{r} m JOIN p{r} p USING (cluster, channel)), {leading(f'md{r}', f'q{r}')},
a{r} AS MATERIALIZED (SELECT series_id, cluster, dist FROM (SELECT g.series_id, p.cluster, round(greatest(0.0, sum(CASE WHEN g.i = g.j THEN g.s ELSE 0 END) - sum(g.s * (p.v[g.i + 1] * p.v[g.j + 1] + q.v[g.i + 1] * q.v[g.j + 1]))), 9) AS dist FROM gi g, p{r} p JOIN q{r} q USING (cluster, channel) GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY series_id ORDER BY dist, cluster) = 1)""")
    return ",".join(parts)


def _ways(measure: str, channels: int, i: str, j: str, up: str, left: str, corner: str, c: float = 1.0) -> list[str]:
    """Corner, up, left of cell (i, j), counted from 1, over p.x0.. (template) and p.y0.. lists."""
    if measure == "dtw":
        cost = " + ".join(f"(p.x{d}[{i}] - p.y{d}[{j}]) * (p.x{d}[{i}] - p.y{d}[{j}])" for d in range(channels))
        return [f"{corner} + ({cost})", f"{up} + ({cost})", f"{left} + ({cost})"]
    x, y, xp, yp = f"p.x0[{i}]", f"p.y0[{j}]", f"p.x0[greatest({i} - 1, 1)]", f"p.y0[greatest({j} - 1, 1)]"

    def gap(a, b):  # as the kernel rounds it, so that ties stay ties
        return f"sqrt(({a} - {b}) * ({a} - {b}))"

    def cost(new, a, b):
        return f"(CASE WHEN {gap(new, f'(({a} + {b}) / 2)')} <= {gap(a, b)} / 2 + 1e-12 THEN {c} ELSE {c} + least({gap(new, a)}, {gap(new, b)}) END)"

    return [f"{corner} + {gap(x, y)}", f"{up} + {cost(x, xp, y)}", f"{left} + {cost(y, x, yp)}"]


def tables(centroids: str, name: str, measure: str, channels: int, length: int, band: int, source: str = "z", c: float = 1.0) -> str:
    """tb_name(cluster, series_id, ch, i, line): the prefix tables of every centroid and series; ds_name(cluster, series_id,
    dist): the joint distance (dtw) or the sum over channels (msm)."""
    joint = measure == "dtw"
    lists = ", ".join(f"list(value ORDER BY t) FILTER (channel = {d}) AS v{d}" for d in range(channels)) if joint else "list(value ORDER BY t) AS v0"
    used = range(channels) if joint else range(1)
    by = "0 AS ch" if joint else "channel AS ch"
    cell = "least(" + ", ".join(_ways(measure, channels, "(d.i + 1)", "j", "d.line[j + 1]", "acc[j]", "d.line[j]", c)) + ")"
    return f"""
lc_{name} AS MATERIALIZED (SELECT series_id, {by}, {lists} FROM {centroids} GROUP BY {'series_id' if joint else 'series_id, channel'}),
ls_{name} AS MATERIALIZED (SELECT series_id, {by}, {lists} FROM {source} GROUP BY {'series_id' if joint else 'series_id, channel'}),
pp_{name} AS MATERIALIZED (SELECT a.series_id AS cluster, b.series_id, a.ch, {', '.join(f'a.v{d} AS x{d}, b.v{d} AS y{d}' for d in used)} FROM lc_{name} a JOIN ls_{name} b ON a.ch = b.ch),
tb_{name} AS (SELECT cluster, series_id, ch, 0 AS i, list_prepend(0.0::DOUBLE, list_transform(range(1, {length} + 1), lambda j: {_INF})) AS line FROM pp_{name}
  UNION ALL SELECT d.cluster, d.series_id, d.ch, d.i + 1, list_reduce(range(1, {length} + 1), lambda acc, j: list_append(acc, CASE WHEN abs(d.i + 1 - j) > {band} THEN {_INF} ELSE {cell} END), [{_INF}])
  FROM tb_{name} d JOIN pp_{name} p ON p.cluster = d.cluster AND p.series_id = d.series_id AND p.ch = d.ch WHERE d.i < {length}),
kp_{name} AS MATERIALIZED (SELECT * FROM tb_{name}),
ds_{name} AS MATERIALIZED (SELECT cluster, series_id, round(sum(line[{length + 1}]), 9) AS dist FROM kp_{name} WHERE i = {length} GROUP BY ALL)"""


def nearest(distances: str, name: str) -> str:
    return f"{name} AS MATERIALIZED (SELECT series_id, cluster, dist, 0 AS shift, 0 AS channel FROM {distances} QUALIFY row_number() OVER (PARTITION BY series_id ORDER BY dist, cluster) = 1)"


def paths(assigned: str, name: str, measure: str, channels: int, length: int, c: float = 1.0) -> str:
    """wp_name(cluster, series_id, ch, i, j): the cells of the optimal paths of assigned(series_id, cluster), from 1."""
    ways = [f"round({x}, 9)" for x in _ways(measure, channels, "w.i", "w.j", "u.line[w.j + 1]", "h.line[w.j]", "u.line[w.j]", c)]
    return f"""
wp_{name} AS (SELECT p.cluster, p.series_id, p.ch, {length} AS i, {length} AS j FROM pp_{name} p JOIN (SELECT DISTINCT series_id, cluster FROM {assigned}) a ON a.series_id = p.series_id AND a.cluster = p.cluster
  UNION ALL SELECT cluster, series_id, ch, CASE WHEN go = 3 THEN i ELSE i - 1 END, CASE WHEN go = 2 THEN j ELSE j - 1 END FROM (
    SELECT w.cluster, w.series_id, w.ch, w.i, w.j, CASE WHEN w.i = 1 THEN 3 WHEN w.j = 1 THEN 2 WHEN {ways[0]} <= {ways[1]} AND {ways[0]} <= {ways[2]} THEN 1 WHEN {ways[1]} <= {ways[2]} THEN 2 ELSE 3 END AS go
    FROM wp_{name} w JOIN pp_{name} p ON p.cluster = w.cluster AND p.series_id = w.series_id AND p.ch = w.ch JOIN kp_{name} h ON h.cluster = w.cluster AND h.series_id = w.series_id AND h.ch = w.ch AND h.i = w.i JOIN kp_{name} u ON u.cluster = w.cluster AND u.series_id = w.series_id AND u.ch = w.ch AND u.i = w.i - 1
    WHERE w.i > 1 OR w.j > 1))"""


def plain_mean(assigned: str, name: str, source: str = "z") -> str:
    return f"{name} AS MATERIALIZED (SELECT a.cluster AS series_id, s.channel, s.t, avg(s.value) AS value FROM {source} s JOIN (SELECT DISTINCT series_id, cluster FROM {assigned}) a USING (series_id) GROUP BY ALL)"


def kept(fresh: str, before: str, name: str) -> str:
    """Centroids of clusters without members stay."""
    return f"{name} AS MATERIALIZED (SELECT series_id, channel, t, value FROM {fresh} UNION ALL SELECT series_id, channel, t, value FROM {before} WHERE series_id NOT IN (SELECT series_id FROM {fresh}))"


def path_mean(walk: str, name: str, length: int, source: str = "z") -> str:
    """Averages along the paths wp_{walk}."""
    return f"{name} AS MATERIALIZED (SELECT w.cluster AS series_id, s.channel, (w.i - 1)::INTEGER AS t, avg(s.value) AS value FROM wp_{walk} w JOIN {source} s ON s.series_id = w.series_id AND s.t = w.j - 1 GROUP BY ALL)"


def path_step(walk: str, centroids: str, name: str, channels: int, step: float, source: str = "z") -> str:
    """A subgradient step along the paths: minus the mean difference per position (mean path cells over the channels)."""
    return f"""
cn_{name} AS MATERIALIZED (SELECT cluster, i, count(*) / {float(channels)} AS n FROM wp_{walk} GROUP BY ALL),
gr_{name} AS MATERIALIZED (SELECT w.cluster, w.ch, w.i, sum(c.value - s.value) AS g FROM wp_{walk} w JOIN {source} s ON s.series_id = w.series_id AND s.channel = w.ch AND s.t = w.j - 1 JOIN {centroids} c ON c.series_id = w.cluster AND c.channel = w.ch AND c.t = w.i - 1 GROUP BY ALL),
{name} AS MATERIALIZED (SELECT c.series_id, c.channel, c.t, c.value - {step} * coalesce(g.g, 0) / greatest(coalesce(n.n, 0), 1e-9) AS value FROM {centroids} c LEFT JOIN gr_{name} g ON g.cluster = c.series_id AND g.ch = c.channel AND g.i = c.t + 1 LEFT JOIN cn_{name} n ON n.cluster = c.series_id AND n.i = c.t + 1 WHERE c.series_id IN (SELECT cluster FROM wp_{walk}))"""


def path_clustering(k: int, rounds: int, measure: str, channels: int, length: int, band: int, assign=None, step: float = 0.5) -> str:
    """Clusterings whose centroids follow warping paths. assign(centroids, name): CTEs up to ds_{name} in place of the
    measure's own distance."""
    parts = [Q.start(k), plain_mean("a0", "c1")]
    for r in range(1, rounds + 1):
        parts.append(tables(f"c{r}", f"t{r}", measure, channels, length, band))
        if assign:
            parts += [assign(f"c{r}", f"o{r}"), nearest(f"ds_o{r}", f"a{r}")]
        else:
            parts.append(nearest(f"ds_t{r}", f"a{r}"))
        if r < rounds:
            parts.append(paths(f"a{r}", f"t{r}", measure, channels, length))
            parts.append(path_mean(f"t{r}", f"f{r}", length) if measure == "dtw" else path_step(f"t{r}", f"c{r}", f"f{r}", channels, step))
            parts.append(kept(f"f{r}", f"c{r}", f"c{r + 1}"))
    return ",".join(parts)


def fractional(source: str, name: str, length: int, alpha: float) -> str:
    """name: z-scored differences of fractional order of source(series_id, channel, t, value)."""
    return f"""
fw_{name} AS (SELECT 0 AS k, 1.0::DOUBLE AS w UNION ALL SELECT k + 1, w * (k - {alpha}) / (k + 1) FROM fw_{name} WHERE k + 1 < {length}),
fd_{name} AS MATERIALIZED (SELECT a.series_id, a.channel, a.t, sum(b.value * w.w) AS value FROM {source} a JOIN {source} b ON a.series_id = b.series_id AND a.channel = b.channel AND b.t <= a.t JOIN fw_{name} w ON w.k = a.t - b.t GROUP BY ALL), {Q.normal('channel', f'fd_{name}', name)}"""


def medoids(distances: str, k: int, swaps: int) -> str:
    """From e(a, b, dist), self pairs included: ml(l) the medoids after greedy build and up to `swaps` best swaps."""
    parts = [f"e AS MATERIALIZED ({distances})", "m1 AS MATERIALIZED (SELECT [b] AS l FROM (SELECT b FROM e GROUP BY b ORDER BY round(sum(dist), 6), b LIMIT 1))"]
    for i in range(2, k + 1):
        parts.append(f"n{i} AS MATERIALIZED (SELECT a, min(dist) AS d FROM e, m{i - 1} WHERE list_contains(l, b) GROUP BY a), m{i} AS MATERIALIZED (SELECT list_append((SELECT l FROM m{i - 1}), b) AS l FROM (SELECT b FROM e JOIN n{i} USING (a), m{i - 1} WHERE NOT list_contains(l, b) GROUP BY b ORDER BY round(sum(least(dist, d)), 6), b LIMIT 1))")
    last = f"m{k}"
    for s in range(1, swaps + 1):
        parts.append(f"""
w{s} AS MATERIALIZED (SELECT a, min_by(b, rank) AS m, min(dist) AS d1, coalesce(max(dist) FILTER (rank = 2), {_INF}) AS d2 FROM (SELECT a, b, dist, row_number() OVER (PARTITION BY a ORDER BY dist, b) AS rank FROM e, {last} WHERE list_contains(l, b)) WHERE rank <= 2 GROUP BY a),
x{s} AS MATERIALIZED (SELECT o.o, e.b, round(sum(least(e.dist, CASE WHEN w.m = o.o THEN w.d2 ELSE w.d1 END) - w.d1), 6) AS delta FROM e JOIN w{s} w USING (a), (SELECT unnest(l) AS o FROM {last}) o, {last} g WHERE NOT list_contains(g.l, e.b) GROUP BY ALL ORDER BY delta, o.o, e.b LIMIT 1),
s{s} AS MATERIALIZED (SELECT CASE WHEN x.delta < 0 THEN list_transform(g.l, lambda v: CASE WHEN v = x.o THEN x.b ELSE v END) ELSE g.l END AS l FROM {last} g, x{s} x)""")
        last = f"s{s}"
    parts.append(f"ml AS MATERIALIZED (SELECT list_sort(l) AS l FROM {last})")
    return ",".join(parts)


def mixed(ident: str, seed: int = 0) -> str:
    """The clusterer's 64-bit hash of an id, as UHUGEINT."""
    add, one, two = (0x9E3779B97F4A7C15 * (seed + 1)) & 0xFFFFFFFFFFFFFFFF, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
    whole = "18446744073709551616::UHUGEINT"
    z = f"(({ident}::UHUGEINT + {add}::UHUGEINT) % {whole})"
    for shift, factor in ((30, one), (27, two)):
        z = f"((xor({z}::UBIGINT, ({z} // {1 << shift}::UHUGEINT)::UBIGINT)::UHUGEINT * {factor}::UHUGEINT) % {whole})"
    return f"xor({z}::UBIGINT, ({z} // {1 << 31}::UHUGEINT)::UBIGINT)"
