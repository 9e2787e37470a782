"""Trees in plain SQL: a level is a group of table expressions made from the schema alone, never from a model."""

from __future__ import annotations

from treegrow.functions.impurity import sql_score
from treegrow.sources.workloads import TreeSchema


def _continuous(level: int, attr: int, name: str, k: int) -> str:
    below, over = [f"b{j}" for j in range(k)], [f"(t{j} - b{j})" for j in range(k)]
    return f"""SELECT r.path, {attr} AS attr, 0 AS kind, CASE WHEN (v + nxt) / 2 > v THEN (v + nxt) / 2 ELSE nxt END AS threshold, NULL::BIGINT AS mask, NULL::INTEGER[] AS subset, {sql_score(below, over)} AS score
 FROM (SELECT path, v, lead(v) OVER w AS nxt, {', '.join(f'(sum(c{j}) OVER w)::BIGINT AS b{j}' for j in range(k))} FROM
  (SELECT path, {name}::DOUBLE AS v, {', '.join(f'count(*) FILTER (cls = {j}) AS c{j}' for j in range(k))} FROM open{level} WHERE {name} IS NOT NULL GROUP BY ALL) h
  WINDOW w AS (PARTITION BY path ORDER BY v ROWS UNBOUNDED PRECEDING)) r JOIN tot{level} t ON r.path = t.path WHERE nxt IS NOT NULL"""


def _matrix(level: int, name: str, k: int) -> str:
    return f"SELECT path, {name} AS code, {', '.join(f'count(*) FILTER (cls = {j}) AS c{j}' for j in range(k))} FROM open{level} GROUP BY ALL"


def _exhaustive(level: int, attr: int, name: str, k: int) -> str:
    below, over = [f"b{j}" for j in range(k)], [f"(t{j} - b{j})" for j in range(k)]
    return f"""SELECT s.path, {attr} AS attr, 1 AS kind, NULL::DOUBLE AS threshold, mask, subset, {sql_score(below, over)} AS score FROM
 (SELECT m.path, mask, {', '.join(f'sum(c{j})::BIGINT AS b{j}' for j in range(k))}, list(code ORDER BY code) AS subset FROM
  (SELECT *, row_number() OVER (PARTITION BY path ORDER BY code) - 1 AS r FROM ({_matrix(level, name, k)})) m JOIN
  (SELECT path, unnest(range(0, (1 << (count(*) - 1)) - 1)) * 2 + 1 AS mask FROM ({_matrix(level, name, k)}) GROUP BY path HAVING count(*) > 1) x ON m.path = x.path
  WHERE (mask >> r) & 1 = 1 GROUP BY m.path, mask) s JOIN tot{level} t ON s.path = t.path"""


def _ordered(level: int, attr: int, name: str) -> str:
    below, over = ["b0", "b1"], ["(t0 - b0)", "(t1 - b1)"]
    return f"""SELECT path, {attr} AS attr, 1 AS kind, NULL::DOUBLE AS threshold, 0 AS mask, CASE WHEN list_contains(own, lowest) THEN list_sort(own) ELSE list_sort(list_filter(every, lambda x: NOT list_contains(own, x))) END AS subset, score FROM
 (SELECT *, row_number() OVER (PARTITION BY path ORDER BY score, n) AS pick FROM (SELECT o.path, n, own, every, lowest, {sql_score(below, over)} AS score FROM
  (SELECT path, row_number() OVER w AS n, count(*) OVER (PARTITION BY path) AS v, (sum(c0) OVER w)::BIGINT AS b0, (sum(c1) OVER w)::BIGINT AS b1, list(code) OVER w AS own, list(code) OVER (PARTITION BY path) AS every, min(code) OVER (PARTITION BY path) AS lowest
   FROM ({_matrix(level, name, 2)}) WINDOW w AS (PARTITION BY path ORDER BY c0::DOUBLE / (c0 + c1)::DOUBLE, code ROWS UNBOUNDED PRECEDING)) o JOIN tot{level} t ON o.path = t.path WHERE n < v)) WHERE pick = 1"""


def tree_sql(base: str, schema: TreeSchema, depth: int) -> str:
    """The canonical node rows of a tree grown to ``depth``."""
    k, feats = len(schema.classes), schema.features
    label = "CASE " + " ".join(f"WHEN {' AND '.join(f't{j} >= t{i}' for i in range(k) if i != j)} THEN {j}" for j in range(k)) + " END"
    n = " + ".join(f"t{j}" for j in range(k))
    ctes = [f"b0 AS MATERIALIZED (SELECT *, 'T' AS path FROM ({base}))"]
    out = []
    for level in range(depth + 1):
        ctes.append(f"tot{level} AS MATERIALIZED (SELECT path, {', '.join(f'count(*) FILTER (cls = {j}) AS t{j}' for j in range(k))} FROM b{level} GROUP BY path)")
        if level == depth:
            out.append(f"SELECT path, {level} AS depth, true AS is_leaf, {label} AS label, {n} AS n, NULL::VARCHAR AS attr, NULL::DOUBLE AS threshold, NULL::VARCHAR AS subset, NULL::DOUBLE AS score FROM tot{level}")
            break
        ctes.append(f"open{level} AS MATERIALIZED (SELECT * FROM b{level} WHERE path IN (SELECT path FROM tot{level} WHERE greatest({', '.join(f't{j}' for j in range(k))}) < {n}))")
        parts = []
        for a, f in enumerate(feats):
            if f not in schema.categorical:
                parts.append(_continuous(level, a, f, k))
            elif schema.cards[f] <= 12:
                parts.append(_exhaustive(level, a, f, k))
            else:
                parts.append(_ordered(level, a, f))
        ctes.append(f"cand{level} AS MATERIALIZED ({' UNION ALL '.join(parts)})")
        ctes.append(f"win{level} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY path ORDER BY score, attr, kind, coalesce(threshold, 0), mask) AS pick FROM cand{level}) WHERE pick = 1)")
        test = "CASE attr " + " ".join(f"WHEN {a} THEN {f'list_contains(w.subset, {f})' if f in schema.categorical else f'coalesce({f}::DOUBLE < w.threshold, false)'}" for a, f in enumerate(feats)) + " END"
        cols = ", ".join(["o.cls", *(f"o.{f}" for f in feats)])
        ctes.append(f"b{level + 1} AS MATERIALIZED (SELECT {cols}, o.path || CASE WHEN {test} THEN 'L' ELSE 'R' END AS path FROM open{level} o JOIN win{level} w ON o.path = w.path)")
        name = "CASE w.attr " + " ".join(f"WHEN {a} THEN '{f}'" for a, f in enumerate(feats)) + " END"
        out.append(f"SELECT t.path, {level} AS depth, w.path IS NULL AS is_leaf, {label} AS label, {n} AS n, {name} AS attr, w.threshold, array_to_string(w.subset, ',') AS subset, w.score FROM tot{level} t LEFT JOIN win{level} w ON t.path = w.path")
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(out)}"
