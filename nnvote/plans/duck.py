"""The vote-search queries once more as DuckDB SQL, from the parquet tables and the function base alone."""

from __future__ import annotations

from nnvote.functions.hashing import FunctionBase, meet_level_sql
from nnvote.functions.params import collision_prob

DIST2 = "CAST(list_sum(list_transform(list_zip({0}, {1}), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT)"
DOT = "CAST(list_sum(list_transform(list_zip({0}, {1}), lambda z: z[1] * z[2])) AS BIGINT)"


def scaled(scale: int = 1000) -> str:
    return f"list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * {float(scale)} + 0.5) AS BIGINT))"


def embedding_sets(every: int = 20) -> str:
    """objs (vec_id, coords) and qs (query_id, coords)."""
    return f"""vecs AS (SELECT vec_id, {scaled()} AS coords FROM embeddings),
objs AS (SELECT * FROM vecs WHERE vec_id % {every} <> 0),
qs AS (SELECT vec_id AS query_id, coords FROM vecs WHERE vec_id % {every} = 0)"""


def planned(c: int, w: float = 1.0, delta: float = 0.01, v: int = 100) -> str:
    """prm (n, v, m, strict, lookahead): parameters that follow from the number of objects."""
    p1, p2, p4 = (collision_prob(x, w) for x in (1, c, c * c))
    return f"""prm AS MATERIALIZED (SELECT n, v, m, CAST(ceil(alpha * m) AS BIGINT) AS strict, CAST(ceil({p4!r} / {p1!r} * alpha * m) AS BIGINT) AS lookahead FROM (
  SELECT *, CAST(ceil(greatest(ln({1 / delta!r}) / (2 * pow({p1!r} - alpha, 2)), ln(2.0 * n / v) / (2 * pow(alpha - {p2!r}, 2))) - 1e-9) AS BIGINT) AS m FROM (
  SELECT *, (z * {p1!r} + {p2!r}) / (1 + z) AS alpha FROM (SELECT *, sqrt(ln(2.0 * n / v) / ln({1 / delta!r})) AS z FROM (
  SELECT n, CASE WHEN n > {2 * v} THEN {v} ELSE greatest(1, n // 10) END AS v FROM (SELECT CAST(count(*) AS DOUBLE) AS n FROM objs))))))"""


def votes_needed(criterion: str) -> str:
    return f"(SELECT {criterion} FROM prm)"


def histogram(table: str, key: str, text: str, d: int, unit: int = 1000) -> str:
    """(vec_id, coords) as one SELECT."""
    return f"""SELECT vec_id, list_transform(range({d}), lambda i: CAST(floor({float(unit)} * coalesce(cells[i], 0) / total + 0.5) AS BIGINT)) AS coords
FROM (SELECT vec_id, map_from_entries(list((bin, n))) AS cells, sum(n) AS total
      FROM (SELECT vec_id, bin, count(*) AS n FROM (
              SELECT vec_id, CAST(('0x' || substr(md5(token), 1, 8)) AS BIGINT) % {d} AS bin FROM (
                SELECT {key} AS vec_id, unnest(string_split_regex(lower({text}), '[ \\t\\n\\r]+')) AS token FROM {table}) WHERE token <> '')
            GROUP BY ALL) GROUP BY vec_id)"""


def signatures(base: FunctionBase, name: str = "base") -> str:
    """post (fn, bid, vec_id) and qbids (query_id, fn, h)."""
    h = f"CAST(floor(({DOT.format('b.a', 'x.coords')} + b.b) / {float(base.width)}) AS BIGINT)"
    return f"""{planned(base.c)},
{name} AS MATERIALIZED (SELECT * FROM {base.sql_values()} WHERE fn < (SELECT m FROM prm)),
post AS MATERIALIZED (SELECT b.fn, {h} AS bid, x.vec_id FROM objs x, {name} b),
qbids AS MATERIALIZED (SELECT x.query_id, b.fn, {h} AS h FROM qs x, {name} b)"""


def level(h: str, r: int) -> str:
    return f"CAST(floor({h} / {float(r)}) AS BIGINT)"


def votes(radius: int) -> str:
    return f"""votes AS (SELECT q.query_id, p.vec_id, count(*) AS votes FROM post p JOIN qbids q
  ON p.fn = q.fn AND {level('p.bid', radius)} = {level('q.h', radius)} GROUP BY ALL)"""


def decision(radius: int, need: str, c: int, allowed: str = "(SELECT v FROM prm)") -> str:
    """Final SELECT after votes' ingredients."""
    return f"""met AS (SELECT q.query_id, p.vec_id, p.fn FROM post p JOIN qbids q ON p.fn = q.fn AND {level('p.bid', radius)} = {level('q.h', radius)}),
reached AS (SELECT query_id, vec_id, fn FROM met QUALIFY row_number() OVER (PARTITION BY query_id, vec_id ORDER BY fn) = {need}),
judged AS (SELECT query_id, vec_id FROM reached QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY fn, vec_id) <= {allowed}),
near AS (SELECT j.query_id, j.vec_id, {DIST2.format('o.coords', 'q.coords')} AS dist2 FROM judged j JOIN objs o USING (vec_id) JOIN qs q USING (query_id)),
best AS (SELECT query_id, vec_id, dist2 FROM near WHERE dist2 <= {(c * radius) ** 2} QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY dist2, vec_id) = 1)
SELECT q.query_id, CASE WHEN b.vec_id IS NULL THEN 'NO' ELSE 'YES' END AS answer, b.vec_id, b.dist2 FROM qs q LEFT JOIN best b USING (query_id)"""


LEVEL, STEP = 10**14, 10**4


def search(base: FunctionBase, need: str, k: int, order: str = "step", c1: str = "start") -> str:
    """CTEs up to kept (query_id, vec_id, pos, dist2), buckets and stops."""
    c, top = base.c, base.levels
    pos = f"level * {LEVEL}" if order == "level" else f"level * {LEVEL} + step * {STEP} + fn"
    ripe = " ".join(f"WHEN dist2 <= {float(c) ** (2 * (j + 1))} THEN {j}" for j in range(top + 2))
    first = 1 if c1 == "start" else 0
    before = "c1 <= c2 // {0}" if c1 == "start" else "c1 < c2 // {0}"
    within = f"CASE stop WHEN 'C1' THEN {{0}} {'<' if c1 == 'start' else '<='} c1 WHEN 'C2' THEN {{1}} <= c2 ELSE TRUE END"
    return f"""dir AS (SELECT fn, bid, count(*) AS n_obj FROM post GROUP BY ALL),
met AS (SELECT * FROM (SELECT q.query_id, d.fn, d.bid, d.n_obj, q.h, {meet_level_sql('d.bid', 'q.h', c, top)} AS level FROM dir d JOIN qbids q ON d.fn = q.fn) WHERE level IS NOT NULL),
sided AS (SELECT *, bid < h AS lft, row_number() OVER (PARTITION BY query_id, fn, level, bid < h ORDER BY abs(bid - h)) AS r,
                 count(*) FILTER (WHERE bid < h) OVER (PARTITION BY query_id, fn, level) AS nl, count(*) OVER (PARTITION BY query_id, fn, level) AS n FROM met),
stepped AS (SELECT *, CASE WHEN level = 0 THEN 1 WHEN lft THEN r + least(r - 1, n - nl) ELSE r + least(r, nl) END AS step FROM sided),
buckets AS MATERIALIZED (SELECT query_id, fn, bid, n_obj, level, CAST({pos} AS BIGINT) AS pos FROM stepped),
reached AS (SELECT b.query_id, p.vec_id, b.pos FROM post p JOIN buckets b ON p.fn = b.fn AND p.bid = b.bid
            QUALIFY row_number() OVER (PARTITION BY b.query_id, p.vec_id ORDER BY b.pos) = {need}),
qualified AS MATERIALIZED (SELECT r.query_id, r.vec_id, r.pos, {DIST2.format('o.coords', 'q.coords')} AS dist2 FROM reached r JOIN objs o USING (vec_id) JOIN qs q USING (query_id)),
ripened AS (SELECT *, greatest(CASE {ripe} END, pos // {LEVEL} + {first}) AS ripe, (CASE {ripe} END) IS NULL AS never FROM qualified),
numbered AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY pos) AS np, row_number() OVER (PARTITION BY query_id ORDER BY CASE WHEN never THEN 999 ELSE ripe END) AS nr FROM ripened),
ends AS (SELECT query_id, max(CASE WHEN np = {k} + (SELECT v FROM prm) THEN pos END) AS c2, max(CASE WHEN nr = {k} AND NOT never AND ripe <= {top} THEN ripe END) AS c1 FROM numbered GROUP BY query_id),
stops AS (SELECT q.query_id, c1, c2, CASE WHEN c1 IS NOT NULL AND (c2 IS NULL OR {before.format(LEVEL)}) THEN 'C1' WHEN c2 IS NOT NULL THEN 'C2' ELSE 'exhausted' END AS stop FROM qs q LEFT JOIN ends USING (query_id)),
kept AS (SELECT x.query_id, x.vec_id, x.pos, x.dist2 FROM qualified x JOIN stops s USING (query_id) WHERE {within.format(f'x.pos // {LEVEL}', 'x.pos')}),
readb AS (SELECT b.* FROM buckets b JOIN stops s USING (query_id) WHERE {within.format('b.level', 'b.pos')})"""


def top_k(source: str, k: int) -> str:
    return f"SELECT query_id, CAST(rank AS INT) AS rank, vec_id, dist2, sqrt(CAST(dist2 AS DOUBLE)) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist2, vec_id) AS rank FROM {source}) WHERE rank <= {k}"


def exact(k: int, name: str = "exact") -> str:
    return f"{name} AS MATERIALIZED (SELECT q.query_id, o.vec_id, {DIST2.format('o.coords', 'q.coords')} AS dist2 FROM objs o, qs q)"


def static(tables, probes: int = 0) -> str:
    """CTE s_met (query_id, vec_id, rung, tab) of all collisions, and s_r (rung, width)."""
    k = tables.k
    rows = ", ".join(f"({i}, [{', '.join(map(str, tables.a[i]))}]::BIGINT[], {float(tables.u[i])!r}::DOUBLE)" for i in range(len(tables.u)))
    key = "list(CAST(floor((p + floor(u * width)) / width) AS BIGINT) ORDER BY fn)"
    moved = ""
    if probes:
        moved = f""" UNION ALL SELECT query_id, rung, tab, list_transform(range({k}), lambda j: key[j + 1] + CASE WHEN j = m.i THEN m.s ELSE 0 END) AS key
  FROM s_q0, (SELECT i, s FROM range({k}) r(i), (VALUES (-1), (1)) v(s)) m"""
    return f"""s_base AS MATERIALIZED (SELECT * FROM (VALUES {rows}) AS t(fn, a, u)),
s_r AS (SELECT rung, CAST(width AS DOUBLE) AS width FROM (VALUES {", ".join(f"({i}, {w})" for i, w in enumerate(tables.widths))}) t(rung, width)),
s_op AS MATERIALIZED (SELECT x.vec_id, b.fn, b.u, {DOT.format('b.a', 'x.coords')} AS p FROM objs x, s_base b),
s_qp AS MATERIALIZED (SELECT x.query_id, b.fn, b.u, {DOT.format('b.a', 'x.coords')} AS p FROM qs x, s_base b),
s_o AS MATERIALIZED (SELECT vec_id, rung, fn // {k} AS tab, {key} AS key FROM s_op, s_r GROUP BY ALL),
s_q0 AS MATERIALIZED (SELECT query_id, rung, fn // {k} AS tab, {key} AS key FROM s_qp, s_r GROUP BY ALL),
s_q AS (SELECT query_id, rung, tab, key FROM s_q0{moved}),
s_met AS (SELECT q.query_id, o.vec_id, o.rung, o.tab FROM s_o o JOIN s_q q ON o.rung = q.rung AND o.tab = q.tab AND o.key = q.key)"""


def checked(budget: int) -> str:
    """CTE s_chk (query_id, vec_id, rung, dist2)."""
    return f"""s_fst AS (SELECT query_id, rung, vec_id FROM (SELECT query_id, rung, vec_id, min(tab) AS tab FROM s_met GROUP BY ALL)
  QUALIFY row_number() OVER (PARTITION BY query_id, rung ORDER BY tab, vec_id) <= {budget}),
s_chk AS MATERIALIZED (SELECT f.query_id, f.vec_id, f.rung, {DIST2.format('o.coords', 'q.coords')} AS dist2 FROM s_fst f JOIN objs o USING (vec_id) JOIN qs q USING (query_id))"""


def zforest(base: FunctionBase, k: int, bits: int, shift: int, answers: int, budget: int, w: float) -> str:
    """CTEs up to seen (query_id, vec_id, dist2): keys as bit strings, prefixes compared character by character."""
    h = f"CAST(floor(({DOT.format('b.a', 'x.coords')} + b.b) / {float(base.width)}) AS BIGINT) + {shift}"
    z = f"list_aggregate(list_transform(range({bits}), lambda j: list_aggregate(list_transform(g, lambda v: substr(lpad(bin(v), {bits}, '0'), j + 1, 1)), 'string_agg', '')), 'string_agg', '')"
    same = f"coalesce(list_min(list_filter(range({bits * k}), lambda i: substr(o.z, i + 1, 1) <> substr(q.z, i + 1, 1))), {bits * k})"
    return f"""zb AS MATERIALIZED {base.sql_values()},
zo AS MATERIALIZED (SELECT vec_id, tree, {z} AS z FROM (SELECT x.vec_id, b.fn // {k} AS tree, list({h} ORDER BY b.fn) AS g FROM objs x, zb b GROUP BY ALL)),
zq AS MATERIALIZED (SELECT query_id, tree, {z} AS z FROM (SELECT x.query_id, b.fn // {k} AS tree, list({h} ORDER BY b.fn) AS g FROM qs x, zb b GROUP BY ALL)),
zm AS (SELECT q.query_id, o.vec_id, o.tree, {same} AS llcp FROM zo o JOIN zq q ON o.tree = q.tree),
zr AS (SELECT * FROM zm QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY llcp DESC, tree, vec_id) <= {budget}),
zd AS MATERIALIZED (SELECT r.*, {DIST2.format('o.coords', 'q.coords')} AS dist2 FROM zr r JOIN objs o USING (vec_id) JOIN qs q USING (query_id)),
zown AS (SELECT query_id, vec_id, max(llcp) AS llcp, any_value(dist2) AS dist2 FROM zd GROUP BY ALL),
zripe AS (SELECT *, least(llcp, {k} * CAST({bits} + 1 - ceil(log2(greatest(sqrt(CAST(dist2 AS DOUBLE)), 1.0) / {w})) AS BIGINT) + {k - 1}) AS ripe FROM zown),
zstop AS (SELECT query_id, ripe AS stop FROM zripe QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY ripe DESC) = {answers}),
seen AS (SELECT DISTINCT d.query_id, d.vec_id, d.dist2 FROM zd d LEFT JOIN zstop s USING (query_id) WHERE s.stop IS NULL OR d.llcp >= s.stop)"""


def with_(*parts: str) -> str:
    return "WITH " + ",\n".join(parts)
