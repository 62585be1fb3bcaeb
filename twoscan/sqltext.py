"""SQL of the same answers, for checking in another engine: recursive growth of itemsets with identifier lists."""

from __future__ import annotations

from fractions import Fraction

from twoscan.operators.chunking import ChunkPlan


def pairs_cte(pairs: str) -> str:
    return f"pairs AS (SELECT DISTINCT tid, item FROM ({pairs}) WHERE tid IS NOT NULL AND item IS NOT NULL), n AS (SELECT count(DISTINCT tid) AS d FROM pairs)"


def frequent_cte(pairs: str, share: Fraction | None = None, least: int | None = None) -> str:
    """CTEs up to ``g(itemset, k, cnt, support, last, t)``."""
    need = f"len(t) * {share.denominator} >= {share.numerator} * (SELECT d FROM n)" if share is not None else f"len(t) >= {least}"
    return f"""{pairs_cte(pairs)},
f AS (SELECT * FROM (SELECT item, list(tid) AS t FROM pairs GROUP BY item) WHERE {need}),
g0 AS (
  SELECT item::VARCHAR AS itemset, item AS last, 1 AS k, t FROM f
  UNION ALL
  SELECT * FROM (SELECT g0.itemset || '|' || f.item::VARCHAR, f.item, g0.k + 1, list_intersect(g0.t, f.t) AS t FROM g0 JOIN f ON f.item > g0.last) WHERE {need}),
g AS (SELECT itemset, k::BIGINT AS k, len(t)::BIGINT AS cnt, len(t) / (SELECT d FROM n) AS support FROM g0)"""


def frequent(pairs: str, share: Fraction | None = None, least: int | None = None) -> str:
    return f"WITH RECURSIVE {frequent_cte(pairs, share, least)}\nSELECT itemset, k, cnt, support FROM g"


def chunked_cte(pairs: str, share: Fraction, plan: ChunkPlan, counts: tuple[int, ...], order: str = "tid", extra: str = "") -> str:
    """CTEs up to ``local(n, chunk, size, least, itemset, k, cnt)`` for each number of chunks.

    ``order``: storage order over columns of ``tids`` (``extra`` joins what it needs beyond ``tid``).
    """
    p, q = share.numerator, share.denominator
    values = ", ".join(f"({c})" for c in counts)
    return f"""{pairs_cte(pairs)},
v(n) AS (VALUES {values}),
tids AS (SELECT DISTINCT tid FROM pairs),
placed AS (SELECT tids.tid, row_number() OVER (ORDER BY {order}) - 1 AS pos FROM tids {extra}),
chunks AS (SELECT v.n, tid, pos, {plan.chunk_sql("(SELECT d FROM n)", "pos", "v.n")} AS chunk FROM placed CROSS JOIN v),
sizes AS (SELECT n, chunk, count(*) AS size, ({p} * count(*) + {q - 1}) // {q} AS least FROM chunks GROUP BY n, chunk),
f AS (
  SELECT * FROM (
    SELECT c.n, c.chunk, s.size, s.least, item, list(c.tid) AS t
    FROM pairs JOIN chunks c ON pairs.tid = c.tid JOIN sizes s ON s.n = c.n AND s.chunk = c.chunk
    GROUP BY c.n, c.chunk, s.size, s.least, item)
  WHERE len(t) >= least),
l0 AS (
  SELECT n, chunk, size, least, item::VARCHAR AS itemset, item AS last, 1 AS k, t FROM f
  UNION ALL
  SELECT * FROM (
    SELECT l0.n, l0.chunk, l0.size, l0.least, l0.itemset || '|' || f.item::VARCHAR, f.item, l0.k + 1, list_intersect(l0.t, f.t) AS t
    FROM l0 JOIN f ON f.n = l0.n AND f.chunk = l0.chunk AND f.item > l0.last) WHERE len(t) >= least),
local AS (SELECT n, chunk, size, least, itemset, k, len(t) AS cnt FROM l0)"""


def pool_cte(share: Fraction, bound: str = "exact") -> str:
    """CTE ``pool`` over ``local``, with bounds and status."""
    p, q = share.numerator, share.denominator
    lost = f"cnt_high * {q} < {p} * (SELECT d FROM n)" if bound == "exact" else f"(cum_count + n_chunks) * {q} < cum_size * {p} + chunks * {q}"
    return f"""tot AS (SELECT n, count(*) AS chunks, sum(least) AS sum_min FROM sizes GROUP BY n),
p0 AS (
  SELECT local.n, itemset, k, sum(cnt) AS cum_count, count(*) AS n_chunks, sum(least) AS cum_min, sum(size) AS cum_size FROM local GROUP BY local.n, itemset, k),
p1 AS (SELECT p0.*, chunks, cum_count + (sum_min - chunks) - (cum_min - n_chunks) AS cnt_high FROM p0 JOIN tot ON p0.n = tot.n),
pool AS (SELECT *, CASE WHEN n_chunks = chunks THEN 'resolved' WHEN {lost} THEN 'dropped' ELSE 'open' END AS status FROM p1)"""


def scans_cte(pairs: str, share: Fraction, counts: tuple[int, ...]) -> str:
    """CTE ``scans(method, scans)``: of the two-scan miner by number of chunks, and of the level-wise baseline.

    A second scan is needed if any set stays open; a length is scanned if a candidate of it has all its subsets frequent.
    """
    return f"""{chunked_cte(pairs, share, ChunkPlan.sequential(1), counts)}, {pool_cte(share)},
whole AS (SELECT list_sort(string_split(itemset, '|')) AS x, k FROM local WHERE n = 1),
grown AS (SELECT a.k + 1 AS k, list_append(a.x, b.x[-1]) AS y FROM whole a JOIN whole b ON a.k = b.k AND a.x[1:a.k - 1] = b.x[1:b.k - 1] AND a.x[-1] < b.x[-1]),
parts AS (SELECT k, y, unnest(range(1, k + 1)) AS i FROM grown),
cand AS (SELECT p.k, p.y FROM parts p JOIN whole w ON w.k = p.k - 1 AND w.x = list_filter(p.y, lambda v, j: j <> p.i) GROUP BY p.k, p.y HAVING count(*) = p.k),
scans AS (
  SELECT 'two_scan_' || tot.n AS method, 1 + (SELECT count(*) > 0 FROM pool WHERE pool.n = tot.n AND status = 'open')::INT AS scans FROM tot
  UNION ALL SELECT 'level_wise', 1 + (SELECT count(DISTINCT k) FROM cand))"""


def rules_cte(confidence: Fraction) -> str:
    """CTE ``r(antecedent, consequent, cnt, support, confidence)`` over ``g``."""
    return f"""s AS (SELECT string_split(itemset, '|') AS x, k, cnt, support FROM g WHERE k >= 2),
m AS (SELECT x, cnt, support, unnest(range(1, (1 << k::INT) - 1)) AS mask FROM s),
c AS (
  SELECT list_filter(x, lambda v, i: ((mask >> (i - 1)::INT) & 1) = 1) AS a, list_filter(x, lambda v, i: ((mask >> (i - 1)::INT) & 1) = 0) AS b, cnt, support FROM m),
r AS (
  SELECT array_to_string(a, '|') AS antecedent, array_to_string(b, '|') AS consequent, c.cnt, c.support, c.cnt / g.cnt AS confidence
  FROM c JOIN g ON g.itemset = array_to_string(a, '|') WHERE c.cnt * {confidence.denominator} >= g.cnt * {confidence.numerator})"""
