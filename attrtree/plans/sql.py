"""SQL of the split search and of grown levels, for the engine that results are compared with.

Every level derives its splits from the rows by itself; nothing of a Spark result goes in.
"""

from __future__ import annotations

from .inputs import Input


def score(k: int, left: str = "l", total: str = "t") -> str:
    nl = " + ".join(f"{left}{i}" for i in range(k))
    nt = " + ".join(f"{total}{i}" for i in range(k))
    sl = " + ".join(f"CAST({left}{i} AS DOUBLE) * {left}{i}" for i in range(k))
    sr = " + ".join(f"CAST({total}{i} - {left}{i} AS DOUBLE) * ({total}{i} - {left}{i})" for i in range(k))
    return f"round((CAST({nl} AS DOUBLE) - ({sl}) / ({nl}) + CAST(({nt}) - ({nl}) AS DOUBLE) - ({sr}) / (({nt}) - ({nl}))) / ({nt}), 12)"


def bests(name: str, rows: str, source: Input, classes: tuple[str, ...] | None = None) -> str:
    """CTEs ending in {name}: (node, attr, pos, score, kind, threshold, subset, l*, t*), one row per node and attribute; rows: (node, attributes, cls)."""
    classes = classes or source.classes
    k = len(classes)
    counts = ", ".join(f"CAST(sum(CASE WHEN cls = '{c}' THEN 1 ELSE 0 END) AS BIGINT) AS c{i}" for i, c in enumerate(classes))
    pick = lambda p: ", ".join(f"{p}{i}" for i in range(k))
    out, parts = [], []
    for pos, s in enumerate(source.specs):
        cte = f"{name}_{pos}"
        if s.kind == "continuous":
            out.append(f"{cte}c AS (SELECT node, CAST({s.name} AS DOUBLE) AS num, {counts} FROM {rows} WHERE {s.name} IS NOT NULL GROUP BY 1, 2)")
            out.append(f"{cte}p AS (SELECT node, num, {', '.join(f'CAST(sum(c{i}) OVER (PARTITION BY node ORDER BY num ROWS UNBOUNDED PRECEDING) AS BIGINT) AS l{i}, CAST(sum(c{i}) OVER (PARTITION BY node) AS BIGINT) AS t{i}' for i in range(k))} FROM {cte}c)")
            out.append(f"{cte} AS (SELECT node, '{s.name}' AS attr, {pos} AS pos, {score(k)} AS score, 'continuous' AS kind, num AS threshold, NULL::VARCHAR[] AS subset, {pick('l')}, {pick('t')} FROM {cte}p WHERE {' + '.join(f't{i}' for i in range(k))} > {' + '.join(f'l{i}' for i in range(k))})")
        else:
            out.append(f"{cte}c AS (SELECT node, {s.name} AS cat, {counts} FROM {rows} WHERE {s.name} IS NOT NULL GROUP BY 1, 2)")
            out.append(f"{cte}v AS (SELECT *, row_number() OVER (PARTITION BY node ORDER BY cat) - 1 AS i, count(*) OVER (PARTITION BY node) AS nv, {', '.join(f'CAST(sum(c{i}) OVER (PARTITION BY node) AS BIGINT) AS t{i}' for i in range(k))} FROM {cte}c)")
            out.append(f"{cte}m AS (SELECT node, unnest(range(0, (1 << (CAST(nv AS INT) - 1)) - 1)) AS mask FROM (SELECT DISTINCT node, nv FROM {cte}v WHERE nv > 1))")
            out.append(f"{cte}s AS (SELECT m.node, mask, {', '.join(f'CAST(sum(c{i}) AS BIGINT) AS l{i}, max(t{i}) AS t{i}' for i in range(k))}, list(cat ORDER BY cat) AS subset FROM {cte}m m JOIN {cte}v v ON m.node = v.node WHERE i = 0 OR (mask >> CAST(greatest(i - 1, 0) AS INT)) & 1 = 1 GROUP BY 1, 2)")
            out.append(f"{cte} AS (SELECT node, '{s.name}' AS attr, {pos} AS pos, {score(k)} AS score, 'categorical' AS kind, NULL::DOUBLE AS threshold, subset, {pick('l')}, {pick('t')} FROM {cte}s)")
        parts.append(f"SELECT * FROM {cte}")
    out.append(f"{name}_all AS ({' UNION ALL '.join(parts)})")
    out.append(f"{name} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node, attr ORDER BY score, threshold, len(subset), subset) AS turn FROM {name}_all) WHERE turn = 1)")
    return ",\n".join(out)


def winners(name: str, of: str) -> str:
    return f"{name} AS (SELECT * EXCLUDE (best) FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY score, pos, threshold, len(subset), subset) AS best FROM {of}) WHERE best = 1)"


def root(source: Input, classes: tuple[str, ...] | None = None) -> str:
    return f"rows0 AS (SELECT 1 AS node, * FROM ({source.duck}))"


def grown(source: Input, levels: int, min_gain: float = 1e-9) -> str:
    """CTEs rows0 .. rows{levels}: all rows with their node after each level; best{i}: the splits that are made. A null follows the larger child."""
    k = len(source.classes)
    out = [root(source)]
    n = " + ".join(f"CAST(n{i} AS DOUBLE)" for i in range(k))
    squares = " + ".join(f"CAST(n{i} AS DOUBLE) * n{i}" for i in range(k))
    histogram = ", ".join(f"sum(CASE WHEN cls = '{c}' THEN 1 ELSE 0 END) AS n{i}" for i, c in enumerate(source.classes))
    left, known = (" + ".join(f"b.{p}{i}" for i in range(k)) for p in "lt")
    for level in range(levels):
        out.append(f"open{level} AS (SELECT * FROM rows{level} WHERE node >= {1 << level})")
        out.append(bests(f"b{level}", f"open{level}", source))
        out.append(winners(f"w{level}", f"b{level}"))
        out.append(f"nodes{level} AS (SELECT node, {histogram} FROM open{level} GROUP BY 1)")
        out.append(f"best{level} AS (SELECT w.* FROM w{level} w JOIN nodes{level} USING (node) WHERE 1 - ({squares}) / (({n}) * ({n})) - score > {min_gain})")
        test = " ".join(f"WHEN '{s.name}' THEN " + (f"CAST(r.{s.name} AS DOUBLE) <= b.threshold" if s.kind == "continuous" else f"list_contains(b.subset, r.{s.name})") for s in source.specs)
        out.append(f"rows{level + 1} AS (SELECT CASE WHEN b.node IS NULL THEN r.node WHEN coalesce(CASE b.attr {test} END, 2 * ({left}) >= {known}) THEN 2 * r.node ELSE 2 * r.node + 1 END AS node, r.* EXCLUDE (node) FROM rows{level} r LEFT JOIN best{level} b ON r.node = b.node)")
    return ",\n".join(out)
