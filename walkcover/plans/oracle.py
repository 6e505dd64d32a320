"""DuckDB text for the graph queries: chains of common table expressions, one for each sweep."""

from __future__ import annotations

from ..functions.draws import unit_draw_sql

_NATION = """edges AS MATERIALIZED (SELECT least(c_nationkey, s_nationkey) a, greatest(c_nationkey, s_nationkey) b, CAST(count(*) AS DOUBLE) w
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
 WHERE c_nationkey <> s_nationkey GROUP BY 1, 2),
nodes AS MATERIALIZED (SELECT CAST(n_nationkey AS BIGINT) id FROM nation)"""
_SUPP = """held AS MATERIALIZED (SELECT DISTINCT l_orderkey o, l_suppkey i FROM lineitem),
edges AS MATERIALIZED (SELECT x.i a, y.i b, CAST(count(*) AS DOUBLE) w FROM held x JOIN held y ON x.o = y.o AND x.i < y.i GROUP BY 1, 2),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
_PART_R = """held AS MATERIALIZED (SELECT DISTINCT l_orderkey o, l_partkey i FROM lineitem WHERE l_returnflag = 'R'),
edges AS MATERIALIZED (SELECT x.i a, y.i b, CAST(count(*) AS DOUBLE) w FROM held x JOIN held y ON x.o = y.o AND x.i < y.i GROUP BY 1, 2),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
_MIRROR = "arcs AS MATERIALIZED (SELECT CAST(a AS BIGINT) src, CAST(b AS BIGINT) dst, w weight FROM edges UNION ALL SELECT b, a, w FROM edges)"
_USER = """hops AS MATERIALIZED (SELECT user_id src, lead(user_id) OVER (ORDER BY ts, event_id) dst FROM events),
arcs AS MATERIALIZED (SELECT src, dst, CAST(count(*) AS DOUBLE) weight FROM hops WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT src id FROM arcs UNION ALL SELECT dst FROM arcs))"""
_WORD = """tok AS MATERIALIZED (SELECT item_id, regexp_extract_all(lower(text), '[a-z]+') w FROM benchmark),
pairs AS MATERIALIZED (SELECT w[i] a, w[i + 1] b, count(*) n FROM (SELECT w, unnest(range(1, len(w))) i FROM tok WHERE len(w) > 1) GROUP BY 1, 2),
ids AS MATERIALIZED (SELECT row_number() OVER (ORDER BY key) - 1 id, key FROM (SELECT DISTINCT key FROM (SELECT a key FROM pairs UNION ALL SELECT b FROM pairs))),
nodes AS MATERIALIZED (SELECT id FROM ids),
arcs AS MATERIALIZED (SELECT x.id src, y.id dst, CAST(n AS DOUBLE) weight FROM pairs JOIN ids x ON a = x.key JOIN ids y ON b = y.key)"""
_GEO = """edges AS MATERIALIZED (SELECT CAST(n_regionkey AS BIGINT) * 4 a, CAST(n_nationkey AS BIGINT) * 4 + 1 b, 1.0::DOUBLE w FROM nation
 UNION ALL SELECT CAST(c_nationkey AS BIGINT) * 4 + 1, c_custkey * 4 + 2, 1.0 FROM customer UNION ALL SELECT CAST(s_nationkey AS BIGINT) * 4 + 1, s_suppkey * 4 + 3, 1.0 FROM supplier),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
_CS = """edges AS MATERIALIZED (SELECT o_custkey * 2 a, l_suppkey * 2 + 1 b, CAST(count(*) AS DOUBLE) w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
_PAGE = """links AS MATERIALIZED (SELECT page_id, anchor, count(*) n FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) anchor FROM pages) GROUP BY 1, 2),
names AS MATERIALIZED (SELECT anchor, row_number() OVER (ORDER BY anchor) - 1 id FROM (SELECT DISTINCT anchor FROM links)),
edges AS MATERIALIZED (SELECT page_id * 2 a, names.id * 2 + 1 b, CAST(n AS DOUBLE) w FROM links JOIN names USING (anchor)),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
_DOC = """lines AS MATERIALIZED (SELECT DISTINCT doc_id i, line o FROM (SELECT doc_id, unnest(string_split(text, chr(10))) line FROM documents WHERE doc_id IS NOT NULL) WHERE length(line) >= 20),
names AS MATERIALIZED (SELECT o, row_number() OVER (ORDER BY sha256(o)) - 1 id FROM (SELECT o FROM lines GROUP BY o HAVING count(*) >= 2)),
edges AS MATERIALIZED (SELECT i * 2 a, names.id * 2 + 1 b, CAST(1 AS DOUBLE) w FROM lines JOIN names USING (o)),
nodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT a id FROM edges UNION ALL SELECT b FROM edges))"""
GRAPHS = {"nation": f"{_NATION},\n{_MIRROR}", "supp": f"{_SUPP},\n{_MIRROR}", "part_r": f"{_PART_R},\n{_MIRROR}", "part": f"{_PART_R.replace(" WHERE l_returnflag = 'R'", '')},\n{_MIRROR}", "user": _USER, "word": _WORD, "geo": f"{_GEO},\n{_MIRROR}", "cs": f"{_CS},\n{_MIRROR}", "page": f"{_PAGE},\n{_MIRROR}", "doc": f"{_DOC},\n{_MIRROR}"}

#: The nation graph of each return flag's line items.
FLAGS = ("A", "N", "R")
for _f in FLAGS:
    _edges = _NATION[: _NATION.index(",\nnodes")].replace("WHERE ", f"WHERE l_returnflag = '{_f}' AND ")
    GRAPHS[f"nation_{_f}"] = f"{_edges},\nnodes AS MATERIALIZED (SELECT DISTINCT id FROM (SELECT CAST(a AS BIGINT) id FROM edges UNION ALL SELECT b FROM edges)),\n{_MIRROR}"


def costs_sql(lo: int, hi: int, seed: int = 42) -> str:
    return f"CAST({lo} + floor({unit_draw_sql('least(src, dst)', 'greatest(src, dst)', seed=seed)} * {hi - lo + 1}) AS INTEGER)"


def trans(model: str, lo: int = 1, hi: int = 10) -> str:
    p = "weight / sum(weight) OVER (PARTITION BY src)" if model == "probability" else "CAST(1 AS DOUBLE) / count(*) OVER (PARTITION BY src)"
    step = costs_sql(lo, hi) if model == "cost" else "1"
    return f"trans AS MATERIALIZED (SELECT src, dst, {p} p, {step} step FROM arcs UNION ALL SELECT id, id, 1.0, 1 FROM nodes WHERE id NOT IN (SELECT src FROM arcs))"


def base(graph: str, model: str | None = None, **cost) -> str:
    return f"WITH {GRAPHS[graph]}" + (f",\n{trans(model, **cost)}" if model else "")


def _past(name: str, b: int, cols: str) -> str:
    return " UNION ALL ".join(f"SELECT {k} AS left_over, {cols} FROM {name}{k}" for k in range(b))


def cost_chain(seeds: list[int] | str, budget: int, name: str = "c") -> str:
    """Tables (id, v), one for each budget or time, numbered after the prefix: expected costs for each budget; ``seeds`` are ids or a subquery."""
    inside = seeds if isinstance(seeds, str) else ", ".join(map(str, seeds)) or "NULL"
    out = [f"{name}0 AS MATERIALIZED (SELECT id, 0.0::DOUBLE v FROM nodes)"]
    for b in range(1, budget + 1):
        out.append(f"{name}{b} AS MATERIALIZED (SELECT src id, CASE WHEN src IN ({inside}) THEN 0.0 ELSE sum(p * (least(step, {b}) + h.v)) END v FROM trans JOIN ({_past(name, b, 'id, v')}) h ON h.id = dst AND h.left_over = greatest({b} - step, 0) GROUP BY src)")
    return ",\n".join(out)


def gain_chain(seeds: str, budget: int, name: str, cands: str = "SELECT id FROM nodes") -> str:
    """A table (cand, gain) named by the prefix and _gain, of the seeds (a subquery of ids) with each candidate added."""
    out = [f"{name}_s AS MATERIALIZED ({seeds})", f"{name}_0 AS MATERIALIZED (SELECT c.id cand, nodes.id, 0.0::DOUBLE v FROM ({cands}) c CROSS JOIN nodes WHERE c.id NOT IN (SELECT id FROM {name}_s))"]
    for b in range(1, budget + 1):
        past = _past(f"{name}_", b, "cand, id, v")
        out.append(f"{name}_{b} AS MATERIALIZED (SELECT cand, src id, CASE WHEN src = cand OR src IN (SELECT id FROM {name}_s) THEN 0.0 ELSE sum(p * (least(step, {b}) + h.v)) END v FROM trans JOIN ({past}) h ON h.id = dst AND h.left_over = greatest({b} - step, 0) GROUP BY cand, src)")
    out.append(f"{name}_gain AS MATERIALIZED (SELECT cand, sum({budget} - v) gain FROM {name}_{budget} GROUP BY cand)")
    return ",\n".join(out)


def greedy(graph: str, model: str, k: int, budget: int, cands: str = "SELECT id FROM nodes", **cost) -> str:
    """rank, id, margin and gain of greedy selection."""
    parts = [base(graph, model, **cost)]
    for r in range(1, k + 1):
        before = " UNION ALL ".join(f"SELECT id FROM pick{q}" for q in range(1, r)) or "SELECT NULL::BIGINT id WHERE false"
        parts.append(gain_chain(before, budget, f"r{r}", cands))
        parts.append(f"pick{r} AS MATERIALIZED (SELECT cand id, gain FROM r{r}_gain ORDER BY round(gain, 9) DESC, cand LIMIT 1)")
    rows = " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) rank, CAST(p.id AS BIGINT) id, round(p.gain - {f'q.gain' if r > 1 else '0'}, 6) margin, round(p.gain, 6) gain FROM pick{r} p" + (f" CROSS JOIN pick{r - 1} q" if r > 1 else "") for r in range(1, k + 1))
    return ",\n".join(parts) + "\n" + rows


def rescored(graph: str, model: str, picks: str, k: int, budget: int, **cost) -> str:
    """rank, id, margin and gain of seeds given by CTEs ``picks`` that end in a table picks(rank, id)."""
    parts = [base(graph, model, **cost), picks]
    for r in range(1, k + 1):
        parts.append(cost_chain(f"SELECT id FROM picks WHERE rank <= {r}", budget, f"s{r}_"))
        parts.append(f"g{r} AS MATERIALIZED (SELECT sum({budget} - v) gain FROM s{r}_{budget})")
    rows = " UNION ALL ".join(f"SELECT CAST({r} AS INTEGER) rank, CAST(id AS BIGINT) id, round(g{r}.gain - {f'g{r - 1}.gain' if r > 1 else '0'}, 6) margin, round(g{r}.gain, 6) gain FROM picks CROSS JOIN g{r}" + (f" CROSS JOIN g{r - 1}" if r > 1 else "") + f" WHERE rank = {r}" for r in range(1, k + 1))
    return ",\n".join(parts) + "\n" + rows


def arrival_chain(budget: int, seeds: list[int] | None = None, name: str = "f") -> str:
    """Tables (id, v), one for each budget or time, numbered after the prefix: expected arrivals, starts outside the seeds."""
    inside = ", ".join(map(str, seeds or [])) or "NULL"
    skip = f"src NOT IN ({inside})" if seeds else "true"
    start = f"CASE WHEN id IN ({inside}) THEN 0.0 ELSE 1.0 END" if seeds else "1.0"
    out = [f"{name}0 AS MATERIALIZED (SELECT id, CAST({start} AS DOUBLE) v FROM nodes)"]
    for t in range(1, budget + 1):
        past = " UNION ALL ".join(f"SELECT {k} AS at, id, v FROM {name}{k}" for k in range(t))
        out.append(f"{name}{t} AS MATERIALIZED (SELECT dst id, sum(p * h.v) v FROM trans JOIN ({past}) h ON h.id = src AND h.at = {t} - step WHERE {skip} GROUP BY dst)")
    return ",\n".join(out)


def arrival_rows(budget: int, name: str = "f") -> str:
    """A table of (id, t, v) with zeros."""
    every = " UNION ALL ".join(f"SELECT nodes.id, {t} t, coalesce(v, 0.0) v FROM nodes LEFT JOIN {name}{t} USING (id)" for t in range(budget + 1))
    return f"{name}_rows AS MATERIALIZED ({every})"


def pagerank(graph: str, iterations: int, damping: float = 0.85) -> str:
    """CTEs that end in a table pr(id, score)."""
    out = [base(graph), "n AS (SELECT count(*) n FROM nodes)", "share AS MATERIALIZED (SELECT src, dst, weight / sum(weight) OVER (PARTITION BY src) p FROM arcs)", "pr0 AS (SELECT id, 1.0 / n score FROM nodes CROSS JOIN n)"]
    for k in range(1, iterations + 1):
        out.append(f"l{k} AS MATERIALIZED (SELECT coalesce(sum(score), 0.0) loose FROM pr{k - 1} WHERE id NOT IN (SELECT src FROM arcs))")
        out.append(f"pr{k} AS MATERIALIZED (SELECT nodes.id, (1 - {damping}) / n + {damping} * (coalesce(got, 0.0) + loose / n) score FROM nodes CROSS JOIN n CROSS JOIN l{k} LEFT JOIN (SELECT dst id, sum(p * score) got FROM share JOIN pr{k - 1} ON src = id GROUP BY dst) g ON g.id = nodes.id)")
    out.append(f"pr AS (SELECT * FROM pr{iterations})")
    return ",\n".join(out)
