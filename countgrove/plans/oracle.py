"""DuckDB SQL of whole trees and of their parts."""

from __future__ import annotations


def long_form(predictors: list[str], source: str = "base") -> str:
    return " UNION ALL ".join(f"SELECT rid, {i} AS attr, CAST({p} AS DOUBLE) AS v, y FROM {source}" for i, p in enumerate(predictors))


def key_of(l1: str, l0: str, t1: str, t0: str) -> str:
    """The gini key of a cut from class counts left of it and of the node."""
    sq = lambda a, b: f"(CAST({a} AS DOUBLE) * CAST({a} AS DOUBLE) + CAST({b} AS DOUBLE) * CAST({b} AS DOUBLE))"
    left, right, total = f"CAST({l0} + {l1} AS DOUBLE)", f"CAST(({t0} - {l0}) + ({t1} - {l1}) AS DOUBLE)", f"CAST({t0} + {t1} AS DOUBLE)"
    return f"CAST(FLOOR(({sq(l0, l1)} / {left} + {sq(f'({t0} - {l0})', f'({t1} - {l1})')} / {right}) / {total} * 1e12 + 0.5) AS BIGINT)"


def base_key(t1: str, t0: str) -> str:
    t0d, t1d = f"CAST({t0} AS DOUBLE)", f"CAST({t1} AS DOUBLE)"
    return f"CAST(FLOOR(({t0d} * {t0d} + {t1d} * {t1d}) / CAST({t0} + {t1} AS DOUBLE) / CAST({t0} + {t1} AS DOUBLE) * 1e12 + 0.5) AS BIGINT)"


def tree_ctes(view_sql: str, predictors: list[str], label: str, depth: int, share: int = 100) -> str:
    """CTEs up to `grown` (node, depth, rid, y, attr, cut): every row at every node it reaches; attr and cut led there.

    Two classes, ordered predictors, gini, binary cuts; nodes of fewer than (rows div share) rows stay leaves.
    """
    return f"""
WITH RECURSIVE base AS (SELECT rid, {', '.join(predictors)}, CAST({label} AS BIGINT) AS y FROM ({view_sql}) q),
cells AS ({long_form(predictors)}),
least AS (SELECT count(*) // {share} AS m FROM base),
grown AS (
  SELECT CAST(1 AS BIGINT) AS node, 0 AS depth, rid, y, -1 AS attr, CAST(0 AS DOUBLE) AS cut FROM base
  UNION ALL
  SELECT * FROM (
    WITH live AS (SELECT node, depth, rid, y FROM grown WHERE depth < {depth}),
    sized AS (SELECT node, count(*) AS t, sum(y) AS t1 FROM live GROUP BY node HAVING count(*) >= greatest(2, (SELECT m FROM least)) AND sum(y) > 0 AND sum(y) < count(*)),
    counted AS (SELECT l.node, g.attr, g.v, count(*) AS c, sum(l.y) AS c1 FROM live l JOIN sized s ON s.node = l.node JOIN cells g ON g.rid = l.rid GROUP BY l.node, g.attr, g.v),
    upto AS (SELECT node, attr, v, sum(c) OVER w AS l, sum(c1) OVER w AS l1 FROM counted WINDOW w AS (PARTITION BY node, attr ORDER BY v)),
    scored AS (SELECT u.node, u.attr, u.v, {key_of('u.l1', '(u.l - u.l1)', 's.t1', '(s.t - s.t1)')} AS k, {base_key('s.t1', '(s.t - s.t1)')} AS k0 FROM upto u JOIN sized s ON s.node = u.node WHERE u.l < s.t),
    best AS (SELECT node, attr, v FROM scored WHERE k > k0 QUALIFY row_number() OVER (PARTITION BY node ORDER BY k DESC, attr, v) = 1)
    SELECT 2 * l.node + CASE WHEN g.v > b.v THEN 1 ELSE 0 END AS node, l.depth + 1 AS depth, l.rid, l.y, b.attr, b.v AS cut
    FROM live l JOIN best b ON b.node = l.node JOIN cells g ON g.rid = l.rid AND g.attr = b.attr
  ) step
)"""


def tree_sql(view_sql: str, predictors: list[str], label: str, depth: int = 4, share: int = 100) -> str:
    """One row per internal node: node (heap number), depth, attr, cut, n_rows, n_left."""
    names = " ".join(f"WHEN {i} THEN '{p}'" for i, p in enumerate(predictors))
    return tree_ctes(view_sql, predictors, label, depth, share) + f"""
SELECT node // 2 AS node, CAST(depth - 1 AS INTEGER) AS depth, CASE attr {names} END AS attr, cut, count(*) AS n_rows, CAST(sum(CASE WHEN node % 2 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_left
FROM grown WHERE depth > 0 GROUP BY node // 2, depth, attr, cut"""


def leaf_rows_sql(view_sql: str, predictors: list[str], label: str, depth: int = 4, share: int = 100) -> str:
    """CTEs up to `leafed` (rid, y, node): the leaf of each row."""
    return tree_ctes(view_sql, predictors, label, depth, share) + ",\nleafed AS (SELECT rid, y, max(node) AS node FROM grown GROUP BY rid, y)"


def counts_sql(view_sql: str, predictors: list[str], label: str) -> str:
    """The root's count group of two classes, ordered predictors."""
    return f"WITH base AS (SELECT rid, {', '.join(predictors)}, CAST({label} AS BIGINT) AS y FROM ({view_sql}) q), cells AS ({long_form(predictors)}) SELECT attr, v AS ov, CAST(sum(1 - y) AS BIGINT) AS n_0, CAST(sum(y) AS BIGINT) AS n_1 FROM cells GROUP BY attr, v"


def best_cut_sql(view_sql: str, predictors: list[str], label: str) -> str:
    """Best gini cut of each predictor at the root: attr, cut, score_key, n_left."""
    return f"""
WITH base AS (SELECT rid, {', '.join(predictors)}, CAST({label} AS BIGINT) AS y FROM ({view_sql}) q), cells AS ({long_form(predictors)}),
counted AS (SELECT attr, v, count(*) AS c, sum(y) AS c1 FROM cells GROUP BY attr, v),
upto AS (SELECT attr, v, sum(c) OVER w AS l, sum(c1) OVER w AS l1, sum(c) OVER (PARTITION BY attr) AS t, sum(c1) OVER (PARTITION BY attr) AS t1 FROM counted WINDOW w AS (PARTITION BY attr ORDER BY v)),
scored AS (SELECT attr, v, l, {key_of('l1', '(l - l1)', 't1', '(t - t1)')} AS k, {base_key('t1', '(t - t1)')} AS k0 FROM upto WHERE l < t)
SELECT attr, v AS cut, k AS score_key, CAST(l AS BIGINT) AS n_left FROM scored WHERE k > k0 QUALIFY row_number() OVER (PARTITION BY attr ORDER BY k DESC, v) = 1"""


def tree_many_sql(view_sql: str, predictors: list[str], label: str, classes: int, depth: int, share: int = 100) -> str:
    """As tree_sql, for labels 0 to classes - 1."""
    names = " ".join(f"WHEN {i} THEN '{p}'" for i, p in enumerate(predictors))
    J = range(classes)
    squares = lambda cols: "(" + " + ".join(f"CAST({c} AS DOUBLE) * CAST({c} AS DOUBLE)" for c in cols) + ")"
    left, right, whole = [f"u.l_{j}" for j in J], [f"(s.t_{j} - u.l_{j})" for j in J], [f"s.t_{j}" for j in J]
    key = f"CAST(FLOOR(({squares(left)} / CAST(u.l AS DOUBLE) + {squares(right)} / CAST(s.t - u.l AS DOUBLE)) / CAST(s.t AS DOUBLE) * 1e12 + 0.5) AS BIGINT)"
    base = f"CAST(FLOOR({squares(whole)} / CAST(s.t AS DOUBLE) / CAST(s.t AS DOUBLE) * 1e12 + 0.5) AS BIGINT)"
    each = ", ".join(f"count(*) FILTER (WHERE {{y}} = {j}) AS {{c}}_{j}" for j in J)
    return f"""
WITH RECURSIVE base AS (SELECT rid, {', '.join(predictors)}, CAST({label} AS BIGINT) AS y FROM ({view_sql}) q),
cells AS ({long_form(predictors)}),
least AS (SELECT count(*) // {share} AS m FROM base),
grown AS (
  SELECT CAST(1 AS BIGINT) AS node, 0 AS depth, rid, y, -1 AS attr, CAST(0 AS DOUBLE) AS cut FROM base
  UNION ALL
  SELECT * FROM (
    WITH live AS (SELECT node, depth, rid, y FROM grown WHERE depth < {depth}),
    sized AS (SELECT node, count(*) AS t, {each.format(y='y', c='t')} FROM live GROUP BY node HAVING count(*) >= greatest(2, (SELECT m FROM least)) AND count(DISTINCT y) > 1),
    counted AS (SELECT l.node, g.attr, g.v, count(*) AS c, {each.format(y='l.y', c='c')} FROM live l JOIN sized s ON s.node = l.node JOIN cells g ON g.rid = l.rid GROUP BY l.node, g.attr, g.v),
    upto AS (SELECT node, attr, v, sum(c) OVER w AS l, {', '.join(f'sum(c_{j}) OVER w AS l_{j}' for j in J)} FROM counted WINDOW w AS (PARTITION BY node, attr ORDER BY v)),
    scored AS (SELECT u.node, u.attr, u.v, {key} AS k, {base} AS k0 FROM upto u JOIN sized s ON s.node = u.node WHERE u.l < s.t),
    best AS (SELECT node, attr, v FROM scored WHERE k > k0 QUALIFY row_number() OVER (PARTITION BY node ORDER BY k DESC, attr, v) = 1)
    SELECT 2 * l.node + CASE WHEN g.v > b.v THEN 1 ELSE 0 END AS node, l.depth + 1 AS depth, l.rid, l.y, b.attr, b.v AS cut
    FROM live l JOIN best b ON b.node = l.node JOIN cells g ON g.rid = l.rid AND g.attr = b.attr
  ) step
)
SELECT node // 2 AS node, CAST(depth - 1 AS INTEGER) AS depth, CASE attr {names} END AS attr, cut, count(*) AS n_rows, CAST(sum(CASE WHEN node % 2 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_left
FROM grown WHERE depth > 0 GROUP BY node // 2, depth, attr, cut"""
