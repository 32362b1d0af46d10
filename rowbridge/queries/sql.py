"""SQL texts of the methods: CTE chains over fields(cfg, side, tid, col, value)."""

from __future__ import annotations

WORDS = r"[\p{L}\p{N}]+"


def tokens_cte(pattern: str = WORDS, name: str = "tokens", fields: str = "fields") -> str:
    return f"{name} AS (SELECT cfg, side, tid, col, token, count(*) AS tf FROM (SELECT cfg, side, tid, col, unnest(regexp_extract_all(lower(value), '{pattern}')) AS token FROM {fields}) GROUP BY ALL)"


def postings_cte(weight: str = "ln(tf + 1.0) * ln(n::DOUBLE / df + 1)", tokens: str = "tokens", name: str = "post", prefix: str = "") -> str:
    p = prefix
    return f"""{p}bag AS (SELECT cfg, side, tid, token, sum(tf)::BIGINT AS tf FROM {tokens} GROUP BY ALL),
{p}size AS (SELECT cfg, count(*) AS n FROM (SELECT DISTINCT cfg, side, tid FROM {p}bag) GROUP BY cfg),
{p}vocab AS (SELECT cfg, token, count(*) AS df FROM {p}bag GROUP BY cfg, token),
{p}raw AS (SELECT b.cfg, side, tid, token, tf, df, n, {weight} AS w0 FROM {p}bag b JOIN {p}vocab USING (cfg, token) JOIN {p}size USING (cfg)),
{p}norm AS (SELECT cfg, side, tid, sqrt(sum(w0 * w0)) AS norm FROM {p}raw GROUP BY cfg, side, tid),
{name} AS (SELECT r.cfg, r.side, r.tid, token, w0 / norm AS w FROM {p}raw r JOIN {p}norm USING (cfg, side, tid))"""


def tupsim_cte(post: str = "post", name: str = "sim") -> str:
    return f"{name} AS (SELECT r.cfg, r.tid AS rid, s.tid AS sid, sum(r.w * s.w) AS sim FROM {post} r JOIN {post} s ON r.cfg = s.cfg AND r.token = s.token AND r.side = 0 AND s.side = 1 GROUP BY 1, 2, 3)"


def dots_cte(pairs: str, name: str, post: str = "post") -> str:
    return f"{name} AS MATERIALIZED (SELECT c.cfg, rid, sid, sum(a.w * b.w) AS sim FROM {pairs} c JOIN {post} a ON a.cfg = c.cfg AND a.side = 0 AND a.tid = rid JOIN {post} b ON b.cfg = c.cfg AND b.side = 1 AND b.tid = sid AND b.token = a.token GROUP BY 1, 2, 3)"


def best_sim_ctes(k: int, post: str = "post", name: str = "sim", limit: int = 2000, exact=None) -> tuple[str, ...]:
    """sim(cfg, rid, sid, sim) with the k best pairs of every configuration in it, for tables on which all pairs are too many.

    Pairs that share a token of little pair work are scored; a pair that shares others only can be among the k best
    only if what both its rows can reach with these is no less than the k-th score so far.  exact(pairs, name) gives the
    CTEs of the scores; without it they are inner products.
    """
    exact = exact or (lambda pairs, out: (dots_cte(pairs, out, "pj"),))
    meet = lambda rows: f"SELECT DISTINCT r.cfg, r.tid AS rid, s.tid AS sid FROM {rows} r JOIN {rows} s ON r.cfg = s.cfg AND r.token = s.token AND r.side = 0 AND s.side = 1"
    return (
        f"prof AS (SELECT cfg, token, count(*) FILTER (WHERE side = 0)::DOUBLE * count(*) FILTER (WHERE side = 1) AS work, max(w) FILTER (WHERE side = 0) AS mr, max(w) FILTER (WHERE side = 1) AS ms FROM {post} GROUP BY cfg, token)",
        f"pj AS MATERIALIZED (SELECT p.cfg, p.side, p.tid, p.token, p.w, work, CASE WHEN side = 0 THEN ms ELSE mr END AS other FROM {post} p JOIN prof ON prof.cfg = p.cfg AND prof.token = p.token WHERE work > 0)",
        f"pl AS (SELECT * FROM pj WHERE work <= {limit})", f"c1 AS MATERIALIZED ({meet('pl')})", *exact("c1", "s1"),
        f"kth AS (SELECT cfg, min(sim) AS s, count(*) AS n FROM (SELECT cfg, sim, row_number() OVER (PARTITION BY cfg ORDER BY sim DESC) AS r FROM s1) WHERE r <= {k} GROUP BY cfg)",
        f"alive AS (SELECT pj.cfg, side, tid FROM pj LEFT JOIN kth ON kth.cfg = pj.cfg WHERE work > {limit} GROUP BY pj.cfg, side, tid, s, n HAVING sum(w * other) >= CASE WHEN n = {k} THEN s ELSE 0 END - 1e-8)",
        f"ph AS MATERIALIZED (SELECT pj.* FROM pj JOIN alive ON alive.cfg = pj.cfg AND alive.side = pj.side AND alive.tid = pj.tid WHERE work > {limit})",
        f"c2 AS MATERIALIZED ({meet('ph')} EXCEPT SELECT * FROM c1)", *exact("c2", "s2"), f"{name} AS (SELECT * FROM s1 UNION ALL SELECT * FROM s2)",
    )


def known_sim_ctes(known: list[tuple[str, str, str]], k: int, theta: float) -> tuple[str, ...]:
    """sim with the k best pairs by extended similarity in it; known(cfg, left_col, right_col)."""
    rows = ", ".join(f"('{c}', '{a}', '{b}')" for c, a, b in known)
    near = "1.0 - levenshtein(a.token, b.token) / greatest(length(a.token), length(b.token))::DOUBLE"

    def exact(pairs: str, out: str) -> tuple[str, ...]:
        return (
            f"close_{out} AS (SELECT p.cfg, p.rid, p.sid, a.col AS left_col, b.col AS right_col, a.token AS ta, b.token AS tb, a.w AS wa, b.w AS wb, {near} AS ts FROM {pairs} p JOIN kp a ON a.cfg = p.cfg AND a.side = 0 AND a.tid = p.rid JOIN kp b ON b.cfg = p.cfg AND b.side = 1 AND b.tid = p.sid AND b.slot = a.slot WHERE {near} > {theta})",
            fieldsim_cte(name=f"cells_{out}").replace("FROM close)", f"FROM close_{out})"), f"ks_{out} AS (SELECT cfg, rid, sid, sum(fieldsim) AS f FROM cells_{out} GROUP BY 1, 2, 3)", dots_cte(pairs, f"rs_{out}", "rpost"),
            f"{out} AS MATERIALIZED (SELECT c.cfg, c.rid, c.sid, (coalesce(r.sim, 0) + coalesce(f, 0)) / (coalesce(kn, 0) + 1) AS sim FROM {pairs} c LEFT JOIN rs_{out} r USING (cfg, rid, sid) LEFT JOIN ks_{out} USING (cfg, rid, sid) LEFT JOIN kn USING (cfg))",
        )

    return (
        f"known(cfg, left_col, right_col) AS (VALUES {rows})", "kn AS (SELECT cfg, count(*) AS kn FROM known GROUP BY cfg)",
        "kcol AS (SELECT cfg, 0 AS side, left_col AS col, left_col || '=' || right_col AS slot FROM known UNION ALL SELECT cfg, 1, right_col, left_col || '=' || right_col FROM known)",
        "rest AS (SELECT t.* FROM tokens t ANTI JOIN kcol ON kcol.cfg = t.cfg AND kcol.side = t.side AND kcol.col = t.col)", postings_cte(tokens="rest", name="rpost", prefix="r_"),
        "fsize AS (SELECT cfg, side, count(*) AS n FROM (SELECT DISTINCT cfg, side, tid, col FROM tokens) GROUP BY 1, 2)", "fvocab AS (SELECT cfg, side, token, count(*) AS df FROM tokens GROUP BY 1, 2, 3)",
        "fraw AS (SELECT t.cfg, t.side, t.tid, t.col, slot, t.token, ln(tf + 1.0) * ln(n::DOUBLE / df + 1) AS w0 FROM tokens t JOIN kcol ON kcol.cfg = t.cfg AND kcol.side = t.side AND kcol.col = t.col JOIN fvocab v ON v.cfg = t.cfg AND v.side = t.side AND v.token = t.token JOIN fsize z ON z.cfg = t.cfg AND z.side = t.side)",
        "kp AS MATERIALIZED (SELECT cfg, side, tid, col, slot, token, w0 / sqrt(sum(w0 * w0) OVER (PARTITION BY cfg, side, tid, col)) AS w FROM fraw)",
        f"cv AS MATERIALIZED (SELECT a.token AS ta, b.token AS tb, {near} AS ts FROM (SELECT DISTINCT token FROM kp WHERE side = 0) a, (SELECT DISTINCT token FROM kp WHERE side = 1) b WHERE a.token <> b.token AND abs(length(a.token) - length(b.token)) < {1 - theta} * greatest(length(a.token), length(b.token)) + 1e-9 AND {near} > {theta})",
        "spread AS (SELECT cfg, side, tid, slot, token, w FROM kp UNION ALL SELECT cfg, side, tid, slot, tb, w * ts FROM kp JOIN cv ON ta = token WHERE side = 0)",
        "scoped AS (SELECT r.cfg, side, tid, token, w / sqrt(coalesce(kn, 0) + 1) AS w FROM rpost r LEFT JOIN kn ON kn.cfg = r.cfg UNION ALL SELECT s.cfg, side, tid, slot || '#' || token, sum(w) / sqrt(any_value(kn) + 1) FROM spread s JOIN kn ON kn.cfg = s.cfg GROUP BY s.cfg, side, tid, slot, token)",
        *best_sim_ctes(k, "scoped", exact=exact),
    )


def filled_sql(table: str, cols: list[str], name: str) -> str:
    """Names of a table's columns that hold a value."""
    return "(" + " UNION ALL ".join(f"SELECT '{c}' AS {name} FROM {table} HAVING count({c}) > 0" for c in cols) + ")"


def topk_cte(k: str, sim: str = "sim", name: str = "pairs") -> str:
    return f"{name} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY cfg ORDER BY round(sim, 9) DESC, rid, sid)::INT AS rank FROM {sim}) WHERE rank <= {k})"


def field_postings_cte(tokens: str = "tokens", pairs: str = "pairs", name: str = "fpost") -> str:
    return f"""fsize AS (SELECT cfg, side, count(*) AS n FROM (SELECT DISTINCT cfg, side, tid, col FROM {tokens}) GROUP BY 1, 2),
fvocab AS (SELECT cfg, side, token, count(*) AS df FROM {tokens} GROUP BY 1, 2, 3),
fids AS (SELECT DISTINCT cfg, 0 AS side, rid AS tid FROM {pairs} UNION SELECT DISTINCT cfg, 1, sid FROM {pairs}),
fraw AS (SELECT t.cfg, t.side, t.tid, t.col, t.token, ln(tf + 1.0) * ln(n::DOUBLE / df + 1) AS w0 FROM {tokens} t JOIN fids USING (cfg, side, tid) JOIN fvocab USING (cfg, side, token) JOIN fsize USING (cfg, side)),
fnorm AS (SELECT cfg, side, tid, col, sqrt(sum(w0 * w0)) AS norm FROM fraw GROUP BY 1, 2, 3, 4),
{name} AS (SELECT cfg, side, tid, col, token, w0 / norm AS w FROM fraw JOIN fnorm USING (cfg, side, tid, col))"""


def close_cte(theta: float | None, post: str = "fpost", pairs: str = "pairs", known: str = "") -> str:
    """Cells' token pairs above theta; with known, only its cells."""
    sim = "1.0 - levenshtein(a.token, b.token) / greatest(length(a.token), length(b.token))::DOUBLE"
    cond = "a.token = b.token" if theta is None else f"{sim} > {theta}"
    return f"""close AS (SELECT p.cfg, p.rid, p.sid, a.col AS left_col, b.col AS right_col, a.token AS ta, b.token AS tb, a.w AS wa, b.w AS wb, {"1.0" if theta is None else sim} AS ts
  FROM {pairs} p JOIN {post} a ON a.cfg = p.cfg AND a.side = 0 AND a.tid = p.rid JOIN {post} b ON b.cfg = p.cfg AND b.side = 1 AND b.tid = p.sid {known}
  WHERE {cond})"""


def fieldsim_cte(direction: str = "max", name: str = "cells") -> str:
    one = lambda s, o: f"""SELECT cfg, rid, sid, left_col, right_col, sum(w{s} * w{o} * ts) AS f FROM (
    SELECT *, row_number() OVER (PARTITION BY cfg, rid, sid, left_col, right_col, t{s} ORDER BY ts DESC, t{o}) AS rn FROM close) WHERE rn = 1 GROUP BY 1, 2, 3, 4, 5"""  # noqa: E731
    if direction == "left":
        return f"{name} AS ({one('a', 'b').replace(' AS f ', ' AS fieldsim ')})"
    if direction == "right":
        return f"{name} AS ({one('b', 'a').replace(' AS f ', ' AS fieldsim ')})"
    agg = "max(f)" if direction == "max" else "sum(f) / 2"
    return f"{name} AS (SELECT cfg, rid, sid, left_col, right_col, {agg} AS fieldsim FROM ({one('a', 'b')} UNION ALL {one('b', 'a')}) GROUP BY 1, 2, 3, 4, 5)"


def matrix_cte(pairs: str = "pairs", cells: str = "cells", name: str = "matrix", fields: str = "fields") -> str:
    return f"""lcols AS (SELECT DISTINCT cfg, col AS left_col FROM {fields} WHERE side = 0), rcols AS (SELECT DISTINCT cfg, col AS right_col FROM {fields} WHERE side = 1),
kk AS (SELECT cfg, count(*) AS k FROM {pairs} GROUP BY cfg),
sums AS (SELECT cfg, left_col, right_col, sum(fieldsim) AS s, count(*) FILTER (WHERE fieldsim > 0) AS support FROM {cells} GROUP BY 1, 2, 3),
{name} AS (SELECT cfg, left_col, right_col, coalesce(s, 0.0) / k AS sim, coalesce(support, 0)::BIGINT AS support FROM lcols JOIN rcols USING (cfg) JOIN kk USING (cfg) LEFT JOIN sums USING (cfg, left_col, right_col))"""


def assign_cte(threshold: float, matrix: str = "matrix", stage: str = "before", certain_min: float = 0.65) -> str:
    """All one-to-one assignments by a bit mask; matches(cfg, left_col, right_col, sim, delta, rel_delta, klass)."""
    cut = f"CASE WHEN sim < {threshold} THEN 0.0 ELSE sim END" if stage == "before" else "sim"
    return f"""mx AS MATERIALIZED (SELECT cfg, left_col, right_col, sim AS raw, {cut} AS sim, dense_rank() OVER (PARTITION BY cfg ORDER BY left_col) - 1 AS i, dense_rank() OVER (PARTITION BY cfg ORDER BY right_col) - 1 AS j FROM {matrix}),
dims AS (SELECT cfg, max(i) + 1 AS m FROM mx GROUP BY cfg),
walk AS (SELECT cfg, 0::BIGINT AS step, 0::BIGINT AS mask, 0.0::DOUBLE AS total, []::BIGINT[] AS path FROM dims
  UNION ALL SELECT w.cfg, w.step + 1, w.mask + (1::BIGINT << x.j::INT), w.total + x.sim, list_append(w.path, x.j::BIGINT) FROM walk w JOIN mx x ON x.cfg = w.cfg AND x.i = w.step WHERE (w.mask >> x.j::INT) & 1 = 0),
done AS (SELECT w.* FROM walk w JOIN dims d ON d.cfg = w.cfg AND d.m = w.step),
best AS (SELECT cfg, max(total) AS total, arg_max(path, total) AS path FROM done GROUP BY cfg),
chosen AS (SELECT x.*, b.total AS optimum FROM mx x JOIN best b ON b.cfg = x.cfg AND b.path[(x.i + 1)::INT] = x.j WHERE x.sim > 0),
alt AS (SELECT c.cfg, c.i, c.j, max(d.total - CASE WHEN d.path[(c.i + 1)::INT] = c.j THEN c.sim ELSE 0 END) AS other FROM chosen c JOIN done d ON d.cfg = c.cfg GROUP BY 1, 2, 3),
matches AS (SELECT c.cfg, left_col, right_col, raw AS sim, greatest(0, optimum - other) AS delta, greatest(0, optimum - other) / optimum AS rel_delta,
  CASE WHEN raw < {threshold} THEN 'non' WHEN greatest(0, optimum - other) >= {certain_min} THEN 'certain' ELSE 'possible' END AS klass FROM chosen c JOIN alt USING (cfg, i, j))"""


def chain(*ctes: str, select: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(ctes) + "\n" + select
