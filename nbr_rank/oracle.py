"""DuckDB SQL for the graph queries: graphs, pushing, power iteration and walks replayed from their md5 draws."""

from __future__ import annotations

_TWO_WAY = "edges AS (SELECT a AS src, b AS dst FROM pairs UNION ALL SELECT b, a FROM pairs)"
_OL = "FROM orders JOIN lineitem ON o_orderkey = l_orderkey"

EDGES = {
    "customer_supplier": f"pairs AS (SELECT DISTINCT o_custkey AS a, l_suppkey + 1000000000 AS b {_OL}), {_TWO_WAY}",
    "customer_part": f"pairs AS (SELECT DISTINCT o_custkey AS a, l_partkey + 1000000000 AS b {_OL}), {_TWO_WAY}",
    "part_copurchase": "edges AS (SELECT DISTINCT x.l_partkey AS src, y.l_partkey AS dst FROM lineitem x JOIN lineitem y USING (l_orderkey) WHERE x.l_partkey <> y.l_partkey)",
    "next_part": "edges AS (SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) AS dst FROM lineitem) WHERE dst IS NOT NULL AND src <> dst)",
    "next_user": "edges AS (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst)",
    "page_links": "edges AS (SELECT DISTINCT page_id AS src, CAST('0x' || substr(md5(path), 1, 12) AS BIGINT) + 1000000000 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS path FROM pages))",
    "skewed": f"top AS (SELECT max(l_partkey) AS t FROM lineitem), pairs AS (SELECT DISTINCT o_custkey AS a, CAST(floor(t / (l_partkey + 1)) AS BIGINT) + 1000000000 AS b {_OL}, top), {_TWO_WAY}",
}
NODES = "nodes AS (SELECT id, CAST(sum(o) AS BIGINT) AS deg, CAST(sum(i) AS BIGINT) AS in_deg FROM (SELECT src AS id, 1 AS o, 0 AS i FROM edges UNION ALL SELECT dst, 0, 1 FROM edges) GROUP BY id)"
A = "(2.0 + 2.0 * 0.5 / 3)"


def params(alpha: float = 0.2, eps: float = 0.5) -> str:
    return f"params AS (SELECT count(*) AS n, sum(deg) AS m, {alpha} AS alpha, {eps} AS eps, 2.0 + 2.0 * {eps} / 3 AS a, ln(2.0 * greatest(count(*), 2)) AS lf, 1.0 / greatest(count(*), 2) AS delta FROM nodes)"


def graph(name: str, k: int | None = None, alpha: float = 0.2, eps: float = 0.5) -> str:
    """CTEs edges, nodes, params and, with k, s: the k random sources with degree and budget."""
    out = f"{EDGES[name]}, {NODES}, {params(alpha, eps)}"
    if k:
        out += f", s AS (SELECT src, deg, a * lf * deg / (eps * eps * alpha * (1 - alpha)) AS w FROM (SELECT id AS src, deg FROM nodes WHERE deg > 0 ORDER BY md5(concat_ws('|', '7', id)) LIMIT {k}) AS t, params)"
    return out


def push(rule: str, rounds: int, budget: str = "w", alpha: float = 0.2) -> str:
    """CTEs adj and st: the state after each round k. rule: a condition over residue, deg, w, src_deg."""
    return f"""
adj AS (SELECT e.src AS node, e.dst AS dst, d.deg AS dst_deg FROM edges e JOIN nodes d ON d.id = e.dst UNION ALL SELECT id, NULL, NULL FROM nodes),
st AS (
  SELECT 0 AS k, src, src AS node, deg, deg AS src_deg, CAST({budget} AS DOUBLE) AS w, CAST(1 AS DOUBLE) AS residue, CAST(0 AS DOUBLE) AS reserve, CAST(0 AS BIGINT) AS pushed FROM s
  UNION ALL
  SELECT k + 1, src, coalesce(dst, node), CAST(max(coalesce(dst_deg, deg)) AS BIGINT), CAST(max(src_deg) AS BIGINT), max(w),
    sum(CASE WHEN dst IS NOT NULL THEN {1 - alpha} * residue / deg WHEN hit THEN 0 ELSE residue END),
    sum(CASE WHEN dst IS NOT NULL THEN 0 WHEN hit AND deg = 0 THEN reserve + residue WHEN hit THEN reserve + {alpha} * residue ELSE reserve END),
    CAST(sum(CASE WHEN dst IS NOT NULL THEN 0 WHEN hit THEN pushed + deg ELSE pushed END) AS BIGINT)
  FROM (SELECT *, ({rule}) AND residue > 0 AS hit FROM st WHERE k < {rounds}) AS x JOIN adj USING (node)
  WHERE dst IS NULL OR hit GROUP BY k, src, coalesce(dst, node)),
state AS (SELECT * FROM st WHERE k = {rounds})"""


ADAPTIVE = "residue > deg / (0.2 * w)"


def unit(start: str, idx: str, draw: str, seed: int = 7) -> str:
    return f"(CAST('0x' || substr(md5(concat_ws('|', '{seed}', {start}, {idx}, {draw})), 1, 8) AS BIGINT) / 4294967296.0)"


def replay(need: str, alpha: float = 0.2) -> str:
    """CTEs need(src, start, cnt, credit) and ends(start, idx, stop, steps): walks 0 .. cnt - 1 of every start."""
    stay = f"{unit('start', 'idx', '2 * step')} < {alpha}"
    return f"""
need AS ({need}),
nb AS (SELECT src AS id, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS pos, dst FROM edges),
toks AS (SELECT start, unnest(range(0, mx)) AS idx FROM (SELECT start, CAST(max(cnt) AS BIGINT) AS mx FROM need GROUP BY start)),
wk AS (
  SELECT start, idx, cur, deg, step, {stay} OR deg = 0 AS done FROM (SELECT start, idx, start AS cur, deg, 0 AS step FROM toks JOIN nodes ON id = start)
  UNION ALL
  SELECT start, idx, cur, deg, step, {stay} OR deg = 0 FROM (
    SELECT w.start, w.idx, nb.dst AS cur, d.deg, w.step + 1 AS step FROM wk w
    JOIN nb ON nb.id = w.cur AND nb.pos = CAST(floor({unit('w.start', 'w.idx', '2 * w.step + 1')} * w.deg) AS BIGINT) JOIN nodes d ON d.id = nb.dst WHERE NOT w.done)),
ends AS (SELECT start, idx, cur AS stop, step AS steps FROM wk WHERE done)"""


NEED = "SELECT src, node AS start, CAST(ceil(residue * w - 1e-9) AS BIGINT) AS cnt, residue / ceil(residue * w - 1e-9) AS credit FROM state WHERE residue > 0 AND ceil(residue * w - 1e-9) > 0"
ANSWER = """
hit AS (SELECT src, stop AS dst, sum(credit) AS hit FROM need JOIN ends USING (start) WHERE idx < cnt GROUP BY src, stop),
answer AS (SELECT e.src, e.dst, coalesce(st2.reserve, 0) + coalesce(h.hit, 0) AS score FROM edges e JOIN s ON s.src = e.src
  LEFT JOIN state st2 ON st2.src = e.src AND st2.node = e.dst LEFT JOIN hit h ON h.src = e.src AND h.dst = e.dst)"""


def truth(rounds: int = 93, alpha: float = 0.2) -> str:
    """CTE truth(src, dst, pi): power iteration to 1e-9 for the sources s."""
    return push("residue > 0", rounds, "w", alpha) + ", truth AS (SELECT src, node AS dst, reserve AS pi FROM state WHERE reserve > 0)"
