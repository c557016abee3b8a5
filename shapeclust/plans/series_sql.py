"""DuckDB SQL for series operations: CTEs over long(series_id, channel, t, value), used as independent checks."""

from __future__ import annotations

from ..sources.series import VIEWS


def rounded(value: str = "value") -> str:
    return f"round({value}, 6) + 0.0 AS value"


def normal(scope: str = "channel", source: str = "long", name: str = "z") -> str:
    by = "series_id, channel" if scope == "channel" else "series_id"
    return f"{name} AS MATERIALIZED (SELECT series_id, channel, t, CASE WHEN s > 1e-12 THEN (value - m) / s ELSE 0.0 END::DOUBLE AS value FROM (SELECT *, avg(value) OVER (PARTITION BY {by}) AS m, stddev_pop(value) OVER (PARTITION BY {by}) AS s FROM {source}))"


def view(name: str, scope: str | None = "channel") -> str:
    return VIEWS[name].sql + ("," + normal(scope) if scope else "")


def sliding(left: str, right: str, pairs: str, joint: bool, name: str = "best") -> str:
    """best(id_a, id_b[, channel], score, shift): the largest normalised correlation of each pair of `pairs`(id_a, id_b)."""
    per, part = ("", "") if joint else (", channel", ", x.channel")
    join = lambda t: f"{t}.channel = c.channel" if not joint else "true"
    return f"""
na_{name} AS MATERIALIZED (SELECT series_id{per}, sqrt(sum(value * value)) AS n FROM {left} GROUP BY ALL),
nb_{name} AS MATERIALIZED (SELECT series_id{per}, sqrt(sum(value * value)) AS n FROM {right} GROUP BY ALL),
cc_{name} AS MATERIALIZED (SELECT p.id_a, p.id_b{part}, x.t - y.t AS w, sum(x.value * y.value) AS s FROM {pairs} p JOIN {left} x ON x.series_id = p.id_a JOIN {right} y ON y.series_id = p.id_b AND y.channel = x.channel GROUP BY ALL),
{name} AS MATERIALIZED (SELECT id_a, id_b{per}, score, shift FROM (
  SELECT c.id_a, c.id_b{', c.channel' if not joint else ''}, CASE WHEN a.n * b.n > 0 THEN round(c.s / (a.n * b.n), 9) ELSE 0.0 END AS score, CASE WHEN a.n * b.n > 0 THEN c.w ELSE 0 END AS shift,
         row_number() OVER (PARTITION BY c.id_a, c.id_b{', c.channel' if not joint else ''} ORDER BY CASE WHEN a.n * b.n > 0 THEN round(c.s / (a.n * b.n), 9) ELSE 0.0 END DESC, abs(c.w), c.w DESC) AS k
  FROM cc_{name} c JOIN na_{name} a ON a.series_id = c.id_a AND {join('a')} JOIN nb_{name} b ON b.series_id = c.id_b AND {join('b')}) WHERE k = 1)"""


def members(assigned: str, name: str, scope: str = "joint", source: str = "z") -> str:
    """name(series_id, cluster, channel, t, value): aligned, z-scored and centred members of assigned(series_id, cluster, channel, shift)."""
    by = "PARTITION BY series_id" if scope != "split" else "PARTITION BY series_id, channel"
    z = f"CASE WHEN sd > 1e-12 THEN (v - m) / sd ELSE 0.0 END" if scope != "none" else "v"
    return f"""
sh_{name} AS MATERIALIZED (SELECT g.series_id, a.cluster, g.channel, g.t, coalesce(q.value, 0.0) AS v FROM {source} g JOIN {assigned} a ON a.series_id = g.series_id AND a.channel = g.channel
  LEFT JOIN {source} q ON q.series_id = g.series_id AND q.channel = g.channel AND q.t = g.t - a.shift),
zn_{name} AS MATERIALIZED (SELECT series_id, cluster, channel, t, {z} AS v FROM (SELECT *, avg(v) OVER ({by}) AS m, stddev_pop(v) OVER ({by}) AS sd FROM sh_{name})),
{name} AS MATERIALIZED (SELECT series_id, cluster, channel, t, v - avg(v) OVER ({by}) AS value FROM zn_{name})"""


def centroid(source: str, name: str, mode: str = "joint", scope: str = "joint") -> str:
    """name(series_id = cluster, channel, t, value) from members."""
    whole = "PARTITION BY cluster" if mode == "joint" else "PARTITION BY cluster, channel"
    over = "PARTITION BY cluster" if scope == "joint" else "PARTITION BY cluster, channel"
    last = "value" if scope == "none" else "CASE WHEN sd > 1e-12 THEN (value - m) / sd ELSE 0.0 END"
    return f"""
su_{name} AS MATERIALIZED (SELECT cluster, channel, t, sum(value) AS s FROM {source} GROUP BY ALL),
un_{name} AS MATERIALIZED (SELECT cluster, channel, t, CASE WHEN n > 1e-12 THEN s / n ELSE 0.0 END AS value FROM (SELECT *, sqrt(sum(s * s) OVER ({whole})) AS n FROM su_{name})),
{name} AS MATERIALIZED (SELECT cluster AS series_id, channel, t, {last} AS value FROM (SELECT *, avg(value) OVER ({over}) AS m, stddev_pop(value) OVER ({over}) AS sd FROM un_{name}))"""


def assign(centroids: str, name: str, joint: bool = True, source: str = "z") -> str:
    """name(series_id, cluster, channel, shift, dist)"""
    pairs = f"pr_{name} AS MATERIALIZED (SELECT c.series_id AS id_a, x.series_id AS id_b FROM (SELECT DISTINCT series_id FROM {centroids}) c, (SELECT DISTINCT series_id FROM {source}) x)"
    chosen = f"""
ds_{name} AS MATERIALIZED (SELECT id_a, id_b, round({'1 - score' if joint else 'avg(1 - score)'}, 9) AS dist FROM be_{name} {'' if joint else 'GROUP BY id_a, id_b'}),
ow_{name} AS MATERIALIZED (SELECT id_a, id_b, dist FROM (SELECT *, row_number() OVER (PARTITION BY id_b ORDER BY dist, id_a) AS k FROM ds_{name}) WHERE k = 1),
ch_{name} AS MATERIALIZED (SELECT DISTINCT channel FROM {source}),
{name} AS MATERIALIZED (SELECT o.id_b AS series_id, o.id_a AS cluster, h.channel, b.shift, o.dist FROM ow_{name} o JOIN ch_{name} h ON true JOIN be_{name} b ON b.id_a = o.id_a AND b.id_b = o.id_b {'' if joint else 'AND b.channel = h.channel'})"""
    return f"{pairs},{sliding(centroids, source, f'pr_{name}', joint, f'be_{name}')},{chosen}"


def start(k: int, name: str = "a0", source: str = "z") -> str:
    return f"{name} AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % {k})::BIGINT AS cluster, channel, 0 AS shift FROM {source})"


def clustering(k: int, rounds: int, distance: str = "joint", mode: str = "joint") -> str:
    """CTEs up to a{rounds} and c{rounds}."""
    parts = [start(k)]
    for r in range(1, rounds + 1):
        parts += [members(f"a{r - 1}", f"m{r}"), centroid(f"m{r}", f"c{r}", mode), assign(f"c{r}", f"a{r}", distance == "joint")]
    return ",".join(parts)


_INF = "'Infinity'::DOUBLE"


def elastic(measure: str, joint: bool, channels: int, length: int, band: int, **options) -> str:
    """CTEs that end with ends(id_a, id_b, dist) for all pairs of z, by a recursion over the rows of the table of prefixes."""
    used = range(channels) if joint else range(1)
    extra = "" if joint else ", ch"
    point = lambda a, b: "sqrt(" + " + ".join(f"({x} - {y}) * ({x} - {y})" for x, y in zip(a, b, strict=True)) + ")"
    xs, ys = [f"p.x{c}[d.i + 1]" for c in used], [f"p.y{c}[j]" for c in used]
    xp, yp = [f"p.x{c}[greatest(d.i, 1)]" for c in used], [f"p.y{c}[greatest(j - 1, 1)]" for c in used]
    up, left, corner = "d.line[j + 1]", "acc[j]", "d.line[j]"
    first_row, first_cell, outside = f"list_prepend(0.0::DOUBLE, list_transform(range(1, {length} + 1), lambda j: {_INF}))", _INF, _INF
    if measure == "dtw":
        cost = " + ".join(f"({x} - {y}) * ({x} - {y})" for x, y in zip(xs, ys, strict=True))
        cell = f"{cost} + least({up}, {left}, {corner})"
    elif measure == "lcss":
        match = " AND ".join(f"abs({x} - {y}) <= {options['eps']}" for x, y in zip(xs, ys, strict=True))
        cell = f"CASE WHEN {match} THEN {corner} + 1 ELSE greatest({up}, {left}) END"
        first_row, first_cell, outside = f"list_transform(range(0, {length} + 1), lambda j: 0.0::DOUBLE)", "0.0::DOUBLE", "0.0::DOUBLE"
    elif measure == "erp":
        gap = lambda v: "sqrt(" + " + ".join(f"{x} * {x}" for x in v) + ")"
        cell = f"least({corner} + {point(xs, ys)}, {up} + {gap(xs)}, {left} + {gap(ys)})"
        run = lambda side, upto: f"coalesce(list_sum(list_transform(range(1, {upto} + 1), lambda q: {gap([f'p.{side}{c}[q]' for c in used])})), 0.0)::DOUBLE"
        first_row, first_cell = f"list_transform(range(0, {length} + 1), lambda j: {run('y', 'j')})", run("x", "(d.i + 1)")
    elif measure == "twe":
        zx, zy = [f"CASE WHEN d.i > 0 THEN {v} ELSE 0.0 END" for v in xp], [f"CASE WHEN j > 1 THEN {v} ELSE 0.0 END" for v in yp]
        add = f"{options['nu']} + {options['lam']}"
        cell = f"least({corner} + {point(xs, ys)} + {point(zx, zy)} + 2 * {options['nu']} * abs(d.i + 1 - j), {up} + {point(xs, zx)} + {add}, {left} + {point(ys, zy)} + {add})"
    else:
        c = options["c"]

        def cost(new, a, b):
            middle = [f"({p} + {q}) / 2" for p, q in zip(a, b, strict=True)]
            return f"CASE WHEN {point(new, middle)} <= {point(a, b)} / 2 + 1e-12 THEN {c} ELSE {c} + least({point(new, a)}, {point(new, b)}) END"

        cell = f"least({corner} + {point(xs, ys)}, {up} + {cost(xs, xp, ys)}, {left} + {cost(ys, xs, yp)})"
    lists = ", ".join(f"list(value ORDER BY t) FILTER (channel = {c}) AS v{c}" for c in range(channels)) if joint else "list(value ORDER BY t) AS v0"
    cols = ", ".join(f"a.v{c} AS x{c}, b.v{c} AS y{c}" for c in used)
    final = {True: f"1 - line[{length + 1}] / {length}", False: f"line[{length + 1}]"}[measure == "lcss"]
    total = "dist" if joint else ("avg(dist)" if measure == "lcss" else "sum(dist)")
    return f"""
ls AS MATERIALIZED (SELECT series_id{'' if joint else ', channel AS ch'}, {lists} FROM z GROUP BY ALL),
pp AS MATERIALIZED (SELECT a.series_id AS id_a, b.series_id AS id_b{'' if joint else ', a.ch'}, {cols} FROM ls a JOIN ls b ON a.series_id < b.series_id{'' if joint else ' AND a.ch = b.ch'}),
dp AS (SELECT id_a, id_b{extra}, 0 AS i, {first_row} AS line FROM pp p
  UNION ALL SELECT d.id_a, d.id_b{'' if joint else ', d.ch'}, d.i + 1, list_reduce(range(1, {length} + 1), lambda acc, j: list_append(acc, CASE WHEN abs(d.i + 1 - j) > {band} THEN {outside} ELSE {cell} END), [{first_cell}])
  FROM dp d JOIN pp p ON p.id_a = d.id_a AND p.id_b = d.id_b{'' if joint else ' AND p.ch = d.ch'} WHERE d.i < {length}),
each AS (SELECT id_a, id_b, {final} AS dist FROM dp WHERE i = {length}),
ends AS (SELECT id_a, id_b, {total} AS dist FROM each {'' if joint else 'GROUP BY id_a, id_b'})"""
