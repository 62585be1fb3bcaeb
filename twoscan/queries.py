"""Query catalogue: every method, variant, baseline, measure and workload as a callable, with SQL where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from twoscan import sqltext
from twoscan.baselines import levelwise, others
from twoscan.functions import sqlsurface
from twoscan.functions.basketize import display, filter_baskets, to_baskets, to_pairs
from twoscan.functions.exact import percent
from twoscan.operators import measures, merge, parallel, phase1, postprocess, recount, rules
from twoscan.operators.chunking import ChunkPlan, dense_positions, size_chunks
from twoscan.operators.miner import MiningResult, approximate_mine, displayed, two_scan_mine
from twoscan.session import shared_folder, stage, track, unstage
from twoscan.sources import files
from twoscan.workloads import WORKLOADS, table, tiny_baskets

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def _pct(x: str) -> Fraction:
    return percent(x)


def _sql(key: str, pct: str) -> str:
    return sqltext.frequent(WORKLOADS[key].sql, _pct(pct))


# Frequent itemsets of each workload -----------------------------------------------------------------------------------

FREQUENT = {
    "frequent_order_types": ("order_types", "5", ChunkPlan.sequential(4)),
    "frequent_order_types_dense": ("order_types", "1", ChunkPlan.sequential(4)),
    "frequent_order_brands": ("order_brands", "0.5", ChunkPlan.sequential(10)),
    "frequent_order_names": ("order_names", "0.5", ChunkPlan.sequential(10)),
    "frequent_order_suppliers": ("order_suppliers", "0.25", ChunkPlan.by_split()),
    "frequent_order_parts": ("order_parts", "0.25", ChunkPlan.by_split()),
    "frequent_cust_brands": ("cust_brands", "50", ChunkPlan.by_split()),
    "frequent_user_day": ("user_day", "2", ChunkPlan.round_robin(4)),
    "frequent_docs_extents": ("docs_full", "40", ChunkPlan.random_extents(4, 10)),
    "frequent_docs_full": ("docs_full", "40", ChunkPlan.random_rows(2)),
    "frequent_emb_features": ("emb_features", "1", ChunkPlan.by_split()),
    "frequent_single_chunk": ("order_brands", "0.5", ChunkPlan.single()),
    "frequent_by_split": ("order_brands", "0.5", ChunkPlan.by_split()),
}


def mined(key: str, pct: str, plan: ChunkPlan, **options) -> Callable[[SparkSession, str], MiningResult]:
    return lambda spark, d: two_scan_mine(WORKLOADS[key].baskets(spark, d), _pct(pct), plan, **options)


for _name, (_key, _share, _plan) in FREQUENT.items():
    query(_name, _sql(_key, _share))(lambda spark, d, run=mined(_key, _share, _plan): run(spark, d).displayed())

for _name, _options in {
    "tids_array": {"tids": "array"},
    "tids_bits": {"tids": "bits"},
    "no_pruning_rules": {"prune": False},
}.items():
    query(_name, _sql("order_types", "5"))(lambda spark, d, run=mined("order_types", "5", ChunkPlan.sequential(4), **_options): run(spark, d).displayed())

for _name, _strategy in {"recount_flat": "kernel_flat", "recount_prefix": "kernel", "recount_bitmap": "bitmap_sql", "recount_join": "join_count"}.items():
    query(_name, _sql("order_brands", "0.75"))(lambda spark, d, run=mined("order_brands", "0.75", ChunkPlan.sequential(20), strategy=_strategy): run(spark, d).displayed())


@query("frequent_min_count", sqltext.frequent(WORKLOADS["order_brands"].sql, least=250))
def frequent_min_count(spark: SparkSession, d: str) -> DataFrame:
    return two_scan_mine(WORKLOADS["order_brands"].baskets(spark, d), min_count=250, chunks=ChunkPlan.by_split()).displayed()


@query(
    "item_support",
    f"WITH {sqltext.pairs_cte(WORKLOADS['order_brands'].sql)} SELECT item, count(*)::BIGINT AS cnt, count(*) / (SELECT d FROM n) AS support FROM pairs GROUP BY item",
)
def item_support(spark: SparkSession, d: str) -> DataFrame:
    baskets = WORKLOADS["order_brands"].baskets(spark, d)
    total = baskets.count()
    return to_pairs(baskets).groupBy("item").agg(F.count("*").alias("cnt")).withColumn("support", F.col("cnt") / F.lit(max(1, total)))


@query(
    "pair_support",
    f"WITH {sqltext.pairs_cte(WORKLOADS['order_types'].sql)} SELECT a.item || '|' || b.item AS itemset, count(*)::BIGINT AS cnt FROM pairs a JOIN pairs b ON a.tid = b.tid AND a.item < b.item GROUP BY 1",
)
def pair_support(spark: SparkSession, d: str) -> DataFrame:
    """Every pair that occurs, counted by joining the candidates' items to the baskets."""
    baskets = WORKLOADS["order_types"].baskets(spark, d)
    inside = F.expr("flatten(transform(items, (a, i) -> transform(slice(items, i + 2, size(items)), b -> array(a, b))))")
    pool = baskets.select(F.explode(inside).alias("itemset")).distinct().withColumn("k", F.lit(2))
    return recount.by_join(baskets, pool).select(display().alias("itemset"), "cnt")


# Chunks, local sets, pool --------------------------------------------------------------------------------------------

_T5 = sqltext.chunked_cte(WORKLOADS["order_types"].sql, _pct("5"), ChunkPlan.sequential(1), (10,))
_B75 = sqltext.chunked_cte(WORKLOADS["order_brands"].sql, _pct("0.75"), ChunkPlan.sequential(1), (20,))


def _local(spark: SparkSession, d: str, key: str, pct: str, plan: ChunkPlan) -> DataFrame:
    placed = plan.assign(WORKLOADS[key].baskets(spark, d))
    return stage(phase1.mine_chunks(placed, _pct(pct)), "local")


@query("local_sets_by_chunk", f"WITH RECURSIVE {_T5} SELECT chunk::BIGINT AS chunk_id, itemset, k::BIGINT AS k, cnt::BIGINT AS cnt FROM local")
def local_sets_by_chunk(spark: SparkSession, d: str) -> DataFrame:
    local = _local(spark, d, "order_types", "5", ChunkPlan.sequential(10)).where("itemset IS NOT NULL")
    return local.select("chunk_id", display().alias("itemset"), F.col("k").cast("bigint").alias("k"), F.col("local_count").alias("cnt"))


@query("pool_counters", f"WITH RECURSIVE {_T5} SELECT itemset, sum(cnt)::BIGINT AS cum_count, count(*)::BIGINT AS n_chunks FROM local GROUP BY itemset")
def pool_counters(spark: SparkSession, d: str) -> DataFrame:
    return merge.merge_local(_local(spark, d, "order_types", "5", ChunkPlan.sequential(10))).select(display().alias("itemset"), "cum_count", "n_chunks")


def _pool(spark: SparkSession, d: str, bound: str = "exact") -> DataFrame:
    local = _local(spark, d, "order_brands", "0.75", ChunkPlan.sequential(20))
    return merge.with_bounds(merge.merge_local(local), merge.chunk_totals(local), _pct("0.75"), bound)


for _name, _status, _bound in (("pool_resolved", "resolved", "exact"), ("pool_hopeless", "dropped", "exact"), ("pool_to_recount", "open", "exact"), ("pool_hopeless_printed", "dropped", "printed")):
    query(_name, f"WITH RECURSIVE {_B75}, {sqltext.pool_cte(_pct('0.75'), _bound)} SELECT itemset, cum_count::BIGINT AS cum_count, n_chunks::BIGINT AS n_chunks FROM pool WHERE status = '{_status}'")(
        lambda spark, d, status=_status, bound=_bound: _pool(spark, d, bound).where(F.col("status") == status).select(display().alias("itemset"), "cum_count", "n_chunks")
    )


@query(
    "approx_pool",
    f"WITH RECURSIVE {_B75}, {sqltext.pool_cte(_pct('0.75'))} SELECT itemset, cum_count::BIGINT AS cnt_low, cnt_high::BIGINT AS cnt_high, status = 'resolved' AS exact FROM pool WHERE status <> 'dropped'",
)
def approx_pool(spark: SparkSession, d: str) -> DataFrame:
    got = approximate_mine(WORKLOADS["order_brands"].baskets(spark, d), _pct("0.75"), ChunkPlan.sequential(20))
    return got.itemsets.select(display().alias("itemset"), "cnt_low", "cnt_high", "exact")


@query("prune_report", f"WITH RECURSIVE {_B75}, {sqltext.pool_cte(_pct('0.75'))} SELECT count(*) AS pool, count(*) FILTER (status = 'resolved') AS resolved, count(*) FILTER (status = 'dropped') AS dropped, count(*) FILTER (status = 'open') AS open FROM pool")
def prune_report(spark: SparkSession, d: str) -> DataFrame:
    return measures.prune_report(_pool(spark, d))


_PLANS = {
    "chunks_sequential": ChunkPlan.sequential(7),
    "chunks_random_extents": ChunkPlan.random_extents(7, 50),
    "chunks_random_rows": ChunkPlan.random_rows(7),
    "chunks_round_robin": ChunkPlan.round_robin(7),
}
for _name, _plan in _PLANS.items():
    _placed = f"WITH {sqltext.pairs_cte(WORKLOADS['order_types'].sql)}, p AS (SELECT tid, row_number() OVER (ORDER BY tid) - 1 AS pos FROM (SELECT DISTINCT tid FROM pairs))"
    query(_name, f"{_placed} SELECT {_plan.chunk_sql('(SELECT d FROM n)')}::BIGINT AS chunk_id, count(*)::BIGINT AS size, min(tid)::BIGINT AS first_tid, max(tid)::BIGINT AS last_tid FROM p GROUP BY 1")(
        lambda spark, d, plan=_plan: plan.assign(WORKLOADS["order_types"].baskets(spark, d, staged=False))
        .groupBy(F.col("chunk_id").cast("bigint").alias("chunk_id"))
        .agg(F.count("*").alias("size"), F.min("tid").alias("first_tid"), F.max("tid").alias("last_tid"))
    )

SWEEP = (2, 4, 7, 10, 20, 30)
_SWEEP_SQL = """, per AS (SELECT s.n, s.chunk, count(l.itemset) AS m FROM sizes s LEFT JOIN local l ON l.n = s.n AND l.chunk = s.chunk GROUP BY s.n, s.chunk),
a AS (SELECT n, max(m) AS largest, avg(m) AS mean, sum(m) AS total FROM per GROUP BY n),
b AS (SELECT n, count(DISTINCT itemset) AS pool FROM local GROUP BY n)
"""


def _sweep_row(local: DataFrame, n: int) -> DataFrame:
    sizes = measures.local_set_sizes(local).crossJoin(measures.pool_size(local))
    return sizes.select(F.lit(n).cast("bigint").alias("n"), "largest", "mean", F.col("total").alias("local_sum"), "pool", (F.col("total") / F.col("pool")).alias("overlap"))


@query(
    "chunk_sweep",
    f"WITH RECURSIVE {sqltext.chunked_cte(WORKLOADS['order_brands'].sql, _pct('0.75'), ChunkPlan.sequential(1), SWEEP)}{_SWEEP_SQL} SELECT a.n::BIGINT AS n, largest::BIGINT AS largest, mean, total::BIGINT AS local_sum, pool::BIGINT AS pool, total / pool AS overlap FROM a JOIN b ON a.n = b.n",
)
def chunk_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Pool and local sets against the number of chunks."""
    baskets = WORKLOADS["order_brands"].baskets(spark, d)
    placed = stage(ChunkPlan.sequential(1).assign(baskets), "placed").drop("chunk_id")
    total = placed.count()
    rows = [_sweep_row(stage(phase1.mine_chunks(placed.withColumn("chunk_id", ChunkPlan.sequential(n).chunk_of(F.col("pos"), total)), _pct("0.75")), "local"), n) for n in SWEEP]
    return reduce(DataFrame.unionByName, rows)


SKEW = (5, 10, 15, 20, 25, 30)
SKEW_SHARE = "60"
_SKEW_PLANS = {"sequential": ChunkPlan.sequential(1), "random": ChunkPlan.random_extents(1, 1)}


def skew_rows(spark: SparkSession, d: str, counts: tuple[int, ...] = SKEW, pct: str = SKEW_SHARE) -> DataFrame:
    """Documents in order of language, dealt sequentially and by permuted extents."""
    lang = table(spark, d, "documents").select(F.col("doc_id").alias("tid"), "lang")
    baskets = stage(WORKLOADS["docs_full"].baskets(spark, d, staged=False).join(lang, "tid"), "baskets-lang")
    placed = stage(ChunkPlan.sequential(1, ("lang", "tid")).assign(baskets), "placed").drop("chunk_id")
    total, rows = placed.count(), []
    for how, plan in _SKEW_PLANS.items():
        for n in counts:
            local = stage(phase1.mine_chunks(placed.withColumn("chunk_id", plan.with_n(n).chunk_of(F.col("pos"), total)), _pct(pct)), "local")
            rows.append(_sweep_row(local, n).select(F.lit(how).alias("dealt"), "n", "local_sum", "pool"))
    return reduce(DataFrame.unionByName, rows)


def _skew_sql(how: str) -> str:
    cte = sqltext.chunked_cte(WORKLOADS["docs_full"].sql, _pct(SKEW_SHARE), _SKEW_PLANS[how], SKEW, "lang, tids.tid", "JOIN documents ON doc_id = tids.tid")
    return f"(WITH RECURSIVE {cte}{_SWEEP_SQL} SELECT '{how}' AS dealt, a.n::BIGINT AS n, total::BIGINT AS local_sum, pool::BIGINT AS pool FROM a JOIN b ON a.n = b.n)"


query("skew_sweep", f"SELECT * FROM {_skew_sql('sequential')} UNION ALL SELECT * FROM {_skew_sql('random')}")(skew_rows)


@query(
    "pool_accuracy",
    f"""WITH RECURSIVE {_B75}, fr AS ({_sql("order_brands", "0.75")}), u AS (SELECT DISTINCT itemset FROM local)
SELECT count(u.itemset) AS pool, count(fr.itemset) AS frequent, count(*) FILTER (fr.itemset IS NULL) AS false_positives, count(*) FILTER (u.itemset IS NULL) AS false_negatives,
  count(*) FILTER (u.itemset IS NOT NULL AND fr.itemset IS NOT NULL) / count(u.itemset) AS precision, count(*) FILTER (u.itemset IS NOT NULL AND fr.itemset IS NOT NULL) / count(fr.itemset) AS recall
FROM u FULL JOIN fr ON u.itemset = fr.itemset""",
)
def pool_accuracy(spark: SparkSession, d: str) -> DataFrame:
    got = two_scan_mine(WORKLOADS["order_brands"].baskets(spark, d), _pct("0.75"), ChunkPlan.sequential(20))
    return measures.pool_accuracy(got.pool, got.itemsets)


@query(
    "pool_bound",
    f"""WITH RECURSIVE {_B75}, per AS (SELECT chunk, count(*) AS m FROM local GROUP BY chunk), p AS (SELECT count(DISTINCT itemset) AS pool FROM local)
SELECT pool, (SELECT max(m) FROM per) * (SELECT count(*) FROM sizes) AS most, pool <= (SELECT max(m) FROM per) * (SELECT count(*) FROM sizes) AS holds FROM p""",
)
def pool_bound(spark: SparkSession, d: str) -> DataFrame:
    from twoscan.operators.checks import pool_bound as bound

    return bound(_local(spark, d, "order_brands", "0.75", ChunkPlan.sequential(20)))


@query("local_balance")
def local_balance(spark: SparkSession, d: str) -> DataFrame:
    return measures.balance(_local(spark, d, "order_brands", "0.75", ChunkPlan.round_robin(8)))


WIDTH = 4096
_HASH = f"""WITH RECURSIVE hashed AS (SELECT DISTINCT tid % {WIDTH} AS tid, item FROM ({WORKLOADS["order_types"].sql})),
f AS (SELECT item, list(tid) AS t FROM hashed GROUP BY item),
h AS (SELECT item::VARCHAR AS itemset, item AS last, 1 AS k, t FROM f UNION ALL SELECT h.itemset || '|' || f.item, f.item, h.k + 1, list_intersect(h.t, f.t) FROM h JOIN f ON f.item > h.last),
fr AS ({_sql("order_types", "5")})
SELECT fr.itemset, fr.cnt, len(h.t)::BIGINT AS estimate FROM fr JOIN h ON fr.itemset = h.itemset"""


@query("tids_hashbits", _HASH)
def tids_hashbits(spark: SparkSession, d: str) -> DataFrame:
    """True counts of frequent sets beside those of bit fields in which identifiers share positions."""
    baskets = WORKLOADS["order_types"].baskets(spark, d)
    got = two_scan_mine(baskets, _pct("5"), ChunkPlan.single())
    fields = to_pairs(baskets).select("item", (F.col("tid") % WIDTH + 1).alias("p"))
    bits = fields.groupBy("item", F.bitmap_bucket_number("p").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bits"))
    wanted = got.itemsets.select("itemset", "k", "cnt", F.explode("itemset").alias("item"))
    met = wanted.join(bits, "item").groupBy("itemset", "k", "cnt", "bucket").agg(F.bitmap_count(F.bitmap_and_agg("bits")).alias("c"), F.count("*").alias("m"))
    return met.where("m = k").groupBy("itemset", "cnt").agg(F.sum("c").alias("estimate")).select(display().alias("itemset"), "cnt", "estimate")


@query("bitfield_error", f"SELECT count(*) AS sets, sum(abs(cnt - estimate))::BIGINT AS error FROM ({_HASH})")
def bitfield_error(spark: SparkSession, d: str) -> DataFrame:
    both = tids_hashbits(spark, d)
    return measures.bitfield_error(both.select("itemset", F.col("estimate").alias("cnt")), both.select("itemset", "cnt"))


# Baselines -----------------------------------------------------------------------------------------------------------

for _name, _key, _share, _subset in (
    ("levelwise_order_types", "order_types", "5", "hashtree"),
    ("levelwise_order_brands", "order_brands", "0.5", "hashtree"),
    ("levelwise_bitfield_order_brands", "order_brands", "0.5", "bitfield"),
    ("levelwise_batched_order_brands", "order_brands", "0.25", "batched"),
    ("levelwise_docs_full", "docs_full", "40", "batched"),
):
    query(_name, _sql(_key, _share))(
        lambda spark, d, key=_key, share=_share, subset=_subset: levelwise.mine(WORKLOADS[key].baskets(spark, d), _pct(share), subset).displayed()
    )

for _name, _run in {"encoded_order_types": others.mine_encoded, "one_extension_order_types": others.mine_one_extension, "mllib_order_types": others.mine_mllib}.items():
    query(_name, _sql("order_types", "5"))(lambda spark, d, run=_run: run(WORKLOADS["order_types"].baskets(spark, d), _pct("5")).displayed())

query("enumerate_all_order_types", sqltext.frequent(WORKLOADS["order_types"].sql, least=1))(
    lambda spark, d: others.mine_enumerated(WORKLOADS["order_types"].baskets(spark, d)).displayed()
)


# Cost measures -------------------------------------------------------------------------------------------------------


@query(
    "level_sizes",
    f"WITH RECURSIVE {sqltext.frequent_cte(WORKLOADS['order_brands'].sql, _pct('0.5'))} SELECT k, count(*)::BIGINT AS kept FROM g GROUP BY k",
)
def level_sizes(spark: SparkSession, d: str) -> DataFrame:
    got = mined("order_brands", "0.5", ChunkPlan.single())(spark, d)
    return measures.level_profile(got.local).where("kept > 0").select("k", "kept")


@query(
    "level_profile",
    f"""WITH RECURSIVE {sqltext.frequent_cte(WORKLOADS['order_brands'].sql, _pct('0.5'))},
s AS (SELECT list_sort(string_split(itemset, '|')) AS x, k FROM g),
grown AS (SELECT a.k + 1 AS k, list_append(a.x, b.x[-1]) AS y FROM s a JOIN s b ON a.k = b.k AND a.x[1:a.k - 1] = b.x[1:b.k - 1] AND a.x[-1] < b.x[-1]),
parts AS (SELECT k, y, unnest(range(1, k + 1)) AS i FROM grown),
cand AS (SELECT p.k, p.y FROM parts p JOIN s w ON w.k = p.k - 1 AND w.x = list_filter(p.y, lambda v, j: j <> p.i) GROUP BY p.k, p.y HAVING count(*) = p.k),
many AS (SELECT 1::BIGINT AS k, count(DISTINCT item) AS grown, 0 AS pruned FROM pairs
  UNION ALL SELECT gr.k, gr.n, gr.n - coalesce(c.n, 0) FROM (SELECT k, count(*) AS n FROM grown GROUP BY k) gr LEFT JOIN (SELECT k, count(*) AS n FROM cand GROUP BY k) c ON c.k = gr.k)
SELECT many.k::BIGINT AS k, grown::BIGINT AS grown, pruned::BIGINT AS pruned, (SELECT count(*) FROM s WHERE s.k = many.k)::BIGINT AS kept FROM many""",
)
def level_profile(spark: SparkSession, d: str) -> DataFrame:
    return measures.level_profile(mined("order_brands", "0.5", ChunkPlan.single())(spark, d).local).drop("compares")


CHUNKS = 10


def _scan_rows(spark: SparkSession, d: str) -> DataFrame:
    """Scans and pages of a scan of both methods on each workload."""
    out = []
    for name, (key, pct) in _SCAN_CASES.items():
        baskets = WORKLOADS[key].baskets(spark, d)
        pages = measures.page_reads(measures.plain_bytes(baskets), 1)
        placed = dense_positions(baskets, "tid")
        total = placed.count()
        for n in (1, CHUNKS):
            plan = ChunkPlan.sequential(n)
            dealt = placed.withColumn("chunk_id", plan.chunk_of(F.col("pos"), total))
            out.append((name, pct, f"two_scan_{n}", two_scan_mine(dealt, _pct(pct), plan).scans, pages))
        out.append((name, pct, "level_wise", levelwise.mine(baskets, _pct(pct), "batched").scans, pages))
        unstage(placed, baskets)
    return spark.createDataFrame(out, "workload string, support string, method string, scans bigint, pages bigint")


_SCAN_CASES = {"order_types": ("order_types", "5"), "order_brands": ("order_brands", "0.5"), "order_parts": ("order_parts", "0.25"), "docs_full": ("docs_full", "40")}


def _scans_sql(columns: str) -> str:
    each = [
        f"(WITH RECURSIVE {sqltext.scans_cte(WORKLOADS[key].sql, _pct(pct), (1, CHUNKS))}, bytes AS (SELECT 8 * count(DISTINCT tid) + 4 * count(*) AS b FROM pairs)"
        f" SELECT '{name}' AS workload, '{pct}' AS support, method, scans::BIGINT AS scans, ((b + 4095) // 4096)::BIGINT AS pages FROM scans, bytes)"
        for name, (key, pct) in _SCAN_CASES.items()
    ]
    return f"SELECT {columns} FROM ({' UNION ALL '.join(f'SELECT * FROM {x}' for x in each)})"


@query("scan_counts", _scans_sql("workload, support, method, scans"))
def scan_counts(spark: SparkSession, d: str) -> DataFrame:
    return _scan_rows(spark, d).select("workload", "support", "method", "scans")


@query("page_reads", _scans_sql("workload, support, method, scans * pages AS reads, scans * pages * 12 / 1000::DOUBLE AS io_seconds"))
def page_reads(spark: SparkSession, d: str) -> DataFrame:
    reads = F.col("scans") * F.col("pages")
    return _scan_rows(spark, d).select("workload", "support", "method", reads.alias("reads"), (reads * 12 / 1000).alias("io_seconds"))


@query(
    "table_pages",
    f"WITH {sqltext.pairs_cte(WORKLOADS['order_brands'].sql)} SELECT (8 * count(DISTINCT tid) + 4 * count(*))::BIGINT AS bytes, ((8 * count(DISTINCT tid) + 4 * count(*) + 4095) // 4096)::BIGINT AS pages FROM pairs",
)
def table_pages(spark: SparkSession, d: str) -> DataFrame:
    size = measures.plain_bytes(WORKLOADS["order_brands"].baskets(spark, d))
    return spark.createDataFrame([(size, measures.page_reads(size, 1))], "bytes bigint, pages bigint")


def compare_rows(baskets: DataFrame, workload: str, supports: tuple[str, ...], chunks: int = CHUNKS) -> list[tuple]:
    """Comparisons as they happen, of all lengths and of three items on, where both methods grow candidates alike.

    Two-scan: list elements that merges advance over, in both scans. Level-wise: candidates tested against a basket.
    """
    out, placed = [], ChunkPlan.sequential(chunks).assign(baskets)
    for pct in supports:
        got = two_scan_mine(placed, _pct(pct), count_steps=True)
        late = got.recounted.where("k >= 3") if got.recounted is not None else None
        second, second_late = measures.second_scan_compares(got.recounted), 0
        if late is not None and late.limit(1).count():
            again = recount.count_candidates(placed, late.select("itemset", "k"), "kernel_arrays")
            second_late = measures.second_scan_compares(again)
        out.append((workload, pct, f"two_scan_{chunks}", measures.first_scan_compares(got.local) + second, measures.first_scan_compares(got.local, 3) + second_late))
        base = levelwise.mine(baskets, _pct(pct), "hashtree")
        out.append((workload, pct, "level_wise", base.subset_tests, sum(p.compares for p in base.levels if p.k >= 3)))
    return out


_COMPARES = "workload string, support string, method string, compares bigint, compares_3 bigint"
SUPPORTS = ("0.75", "0.5", "0.33", "0.25")


@query("compare_counts")
def compare_counts(spark: SparkSession, d: str) -> DataFrame:
    """Comparisons of the two-scan miner in ten chunks and of the level-wise one, as support falls."""
    from twoscan.experiments.runs import SHAPES, synth

    rows = compare_rows(WORKLOADS["order_brands"].baskets(spark, d), "order_brands", SUPPORTS)
    rows += compare_rows(synth(spark, SHAPES["T10.I4"], 10_000), "T10.I4.10K", SUPPORTS)
    return spark.createDataFrame(rows, _COMPARES)


_MEM = 64_000


@query(
    "chunk_size_estimate",
    f"""WITH {sqltext.pairs_cte(WORKLOADS["order_brands"].sql)}, s AS (SELECT count(DISTINCT tid) AS d, count(*) AS p, count(DISTINCT item) AS m FROM pairs)
SELECT ({_MEM} * d // (4 * p))::BIGINT AS chunk_rows, ({_MEM} // (4 * m))::BIGINT AS mean_list, ((d + ({_MEM} * d // (4 * p)) - 1) // ({_MEM} * d // (4 * p)))::BIGINT AS chunks FROM s""",
)
def chunk_size_estimate(spark: SparkSession, d: str) -> DataFrame:
    baskets = WORKLOADS["order_brands"].baskets(spark, d)
    n, occurrences = baskets.agg(F.count("*"), F.sum(F.size("items"))).first()
    items = to_pairs(baskets).select("item").distinct().count()
    got = size_chunks(_MEM, Fraction(occurrences, n), items, n)
    return spark.createDataFrame([tuple(got.values())], "chunk_rows bigint, mean_list bigint, chunks bigint")


# Parallel form -------------------------------------------------------------------------------------------------------


@query("parallel_owner", _sql("order_brands", "0.5"))
def parallel_owner(spark: SparkSession, d: str) -> DataFrame:
    return parallel.mine_parallel(WORKLOADS["order_brands"].baskets(spark, d), _pct("0.5"), 4, 2).displayed()


@query(
    "exchange_volume",
    f"""WITH RECURSIVE {sqltext.chunked_cte(WORKLOADS["order_brands"].sql, _pct("0.75"), ChunkPlan.round_robin(1), (1, 2, 4, 8))}, {sqltext.pool_cte(_pct("0.75"))},
s AS (SELECT n, count(*) AS sets FROM local GROUP BY n), o AS (SELECT n, count(*) AS pool, count(*) FILTER (status = 'open') AS open FROM pool GROUP BY n)
SELECT o.n::BIGINT AS nodes, pool, (sets * (o.n - 1))::BIGINT AS set_rows, (open * o.n * (o.n - 1))::BIGINT AS count_rows_all, (open * (o.n - 1))::BIGINT AS count_rows_owner FROM o JOIN s ON s.n = o.n""",
)
def exchange_volume(spark: SparkSession, d: str) -> DataFrame:
    baskets = WORKLOADS["order_brands"].baskets(spark, d)
    return reduce(DataFrame.unionByName, [parallel.exchange_volume(parallel.mine_parallel(baskets, _pct("0.75"), n), n) for n in (1, 2, 4, 8)])


# Rules ---------------------------------------------------------------------------------------------------------------


def _rules_sql(key: str, pct: str, confidence: str) -> str:
    return f"WITH RECURSIVE {sqltext.frequent_cte(WORKLOADS[key].sql, _pct(pct))}, {sqltext.rules_cte(_pct(confidence))}"


def _ruled(key: str, pct: str, confidence: str, how: Callable, plan: ChunkPlan = ChunkPlan.by_split()) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        got = two_scan_mine(WORKLOADS[key].baskets(spark, d), _pct(pct), plan)
        return how(stage(got.itemsets, "frequent"), _pct(confidence), got.n_baskets)

    return run


for _name, _key, _share, _conf, _how in (
    ("rules_exhaustive", "order_types", "5", "50", rules.rules_exhaustive),
    ("rules_growing", "order_types", "5", "50", rules.rules_growing),
    ("rules_cust_brands", "cust_brands", "50", "80", rules.rules_exhaustive),
    ("rules_docs_full", "docs_full", "40", "80", rules.rules_growing),
    ("rules_none", "order_brands", "0.5", "30", rules.rules_growing),
):
    query(_name, f"{_rules_sql(_key, _share, _conf)} SELECT antecedent, consequent, cnt, support, confidence FROM r")(
        lambda spark, d, run=_ruled(_key, _share, _conf, _how): rules.displayed(run(spark, d))
    )


@query(
    "rules_topk",
    f"{_rules_sql('order_types', '5', '20')} SELECT antecedent, consequent, cnt, support, confidence FROM r ORDER BY confidence DESC, antecedent, consequent LIMIT 20",
)
def rules_topk(spark: SparkSession, d: str) -> DataFrame:
    return rules.top_rules(rules.displayed(_ruled("order_types", "5", "20", rules.rules_exhaustive)(spark, d)), 20)


@query(
    "rules_single_consequent",
    f"{_rules_sql('order_types', '5', '20')} SELECT antecedent, consequent, cnt, support, confidence FROM r WHERE consequent NOT LIKE '%|%'",
)
def rules_single_consequent(spark: SparkSession, d: str) -> DataFrame:
    got = two_scan_mine(WORKLOADS["order_types"].baskets(spark, d), _pct("5"))
    return rules.displayed(rules.rules_growing(got.itemsets, _pct("20"), got.n_baskets, max_consequent=1))


@query(
    "rules_interest",
    f"""{_rules_sql("order_types", "5", "20")} SELECT antecedent, consequent, r.cnt, r.support, confidence, confidence / (g.cnt / (SELECT d FROM n)) AS lift,
  r.support - (r.support / confidence) * (g.cnt / (SELECT d FROM n)) AS leverage,
  CASE WHEN confidence < 1 THEN (1 - g.cnt / (SELECT d FROM n)) / (1 - confidence) END AS conviction FROM r JOIN g ON g.itemset = consequent""",
)
def rules_interest(spark: SparkSession, d: str) -> DataFrame:
    got = two_scan_mine(WORKLOADS["order_types"].baskets(spark, d), _pct("5"))
    sets = stage(got.itemsets, "frequent")
    return rules.displayed(rules.with_interest(rules.rules_exhaustive(sets, _pct("20"), got.n_baskets), sets, got.n_baskets))


@query(
    "rules_best_per_antecedent",
    f"{_rules_sql('order_types', '5', '20')} SELECT antecedent, consequent, cnt, support, confidence FROM (SELECT *, row_number() OVER (PARTITION BY antecedent ORDER BY confidence DESC, consequent) AS p FROM r) WHERE p = 1",
)
def rules_best_per_antecedent(spark: SparkSession, d: str) -> DataFrame:
    shown = rules.displayed(_ruled("order_types", "5", "20", rules.rules_exhaustive)(spark, d))
    return rules.best_per_antecedent(shown).drop("place")


_SETS = f"WITH RECURSIVE {sqltext.frequent_cte(WORKLOADS['order_types'].sql, _pct('5'))}, s AS (SELECT *, string_split(itemset, '|') AS x FROM g)"
for _name, _more, _view in (("maximal_sets", "", postprocess.maximal), ("closed_sets", " AND t.cnt = s.cnt", postprocess.closed)):
    query(_name, f"{_SETS} SELECT itemset, k, cnt, support FROM s WHERE NOT EXISTS (SELECT 1 FROM s t WHERE t.k = s.k + 1 AND list_has_all(t.x, s.x){_more})")(
        lambda spark, d, view=_view: displayed(view(stage(mined("order_types", "5", ChunkPlan.by_split())(spark, d).itemsets, "frequent")))
    )


@query("top_itemsets", f"{_SETS} SELECT itemset, k, cnt, support FROM s WHERE k >= 2 ORDER BY cnt DESC, k, itemset LIMIT 10")
def top_itemsets(spark: SparkSession, d: str) -> DataFrame:
    shown = displayed(mined("order_types", "5", ChunkPlan.by_split())(spark, d).itemsets)
    return postprocess.top_itemsets(shown, 10, 2)


@query("closure_check", "SELECT 0::BIGINT AS violations")
def closure_check(spark: SparkSession, d: str) -> DataFrame:
    from twoscan.operators.checks import open_subsets

    got = mined("docs_full", "40", ChunkPlan.by_split())(spark, d)
    return open_subsets(stage(got.itemsets, "frequent")).agg(F.count("*").alias("violations"))


# Worked example ------------------------------------------------------------------------------------------------------

_TINY = "SELECT * FROM (VALUES (1, 'A'), (1, 'B'), (1, 'C'), (2, 'A'), (2, 'B'), (2, 'D'), (3, 'A'), (3, 'D'), (3, 'E'), (4, 'A'), (4, 'B'), (4, 'D')) t(tid, item)"


@query("tiny_example_sets", sqltext.frequent(_TINY, Fraction(1, 2)))
def tiny_example_sets(spark: SparkSession, d: str) -> DataFrame:
    return two_scan_mine(tiny_baskets(spark), Fraction(1, 2), ChunkPlan.sequential(2)).displayed()


@query("tiny_example_rules", f"WITH RECURSIVE {sqltext.frequent_cte(_TINY, Fraction(1, 2))}, {sqltext.rules_cte(Fraction(4, 5))} SELECT antecedent, consequent, cnt, support, confidence FROM r")
def tiny_example_rules(spark: SparkSession, d: str) -> DataFrame:
    got = two_scan_mine(tiny_baskets(spark), Fraction(1, 2), ChunkPlan.sequential(2))
    return rules.displayed(rules.rules_exhaustive(got.itemsets, Fraction(4, 5), got.n_baskets))


# Operators around baskets --------------------------------------------------------------------------------------------


@query(
    "monthly_item_support",
    """WITH o AS (SELECT DISTINCT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, p_type FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey),
c AS (SELECT month, p_type AS item, count(*) AS cnt FROM o GROUP BY 1, 2)
SELECT strftime(month, '%Y-%m') AS month, item, cnt::BIGINT AS cnt, sum(cnt) OVER (PARTITION BY item ORDER BY month)::BIGINT AS running FROM c""",
)
def monthly_item_support(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("month"))
    pairs = WORKLOADS["order_types"].pairs(spark, d).distinct()
    counts = orders.join(pairs, F.col("o_orderkey") == F.col("tid")).groupBy("month", "item").agg(F.count("*").alias("cnt"))
    w = Window.partitionBy("item").orderBy("month").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return counts.select("month", "item", "cnt", F.sum("cnt").over(w).alias("running"))


_LENGTHS = "WITH b AS (SELECT l_orderkey AS tid, p_brand AS brand, p_type AS type, count(DISTINCT l_partkey) AS len FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2, 3)"


def _lengths(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    parts = table(spark, d, "part").select("p_partkey", F.col("p_brand").alias("brand"), F.col("p_type").alias("type"))
    joined = lines.join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return joined.groupBy(F.col("l_orderkey").alias("tid"), "brand", "type").agg(F.countDistinct("l_partkey").alias("len"))


_STATS = "count(*)::BIGINT AS baskets, sum(len)::BIGINT AS items, max(len)::BIGINT AS longest"


def _stats(grouped) -> DataFrame:
    return grouped.agg(F.count("*").alias("baskets"), F.sum("len").alias("items"), F.max("len").alias("longest"))


query("basket_rollup", f"{_LENGTHS} SELECT brand, type, {_STATS} FROM b GROUP BY ROLLUP (brand, type)")(lambda spark, d: _stats(_lengths(spark, d).rollup("brand", "type")))
query("basket_cube", f"{_LENGTHS} SELECT brand, type, {_STATS} FROM b GROUP BY CUBE (brand, type)")(lambda spark, d: _stats(_lengths(spark, d).cube("brand", "type")))
query("basket_grouping_sets", f"{_LENGTHS} SELECT brand, type, {_STATS} FROM b GROUP BY GROUPING SETS ((brand), (type), ())")(
    lambda spark, d: _stats(_lengths(spark, d).groupingSets([["brand"], ["type"], []], "brand", "type"))
)


@query(
    "event_baskets_tumbling",
    "SELECT user_id, date_trunc('day', ts)::DATE::VARCHAR AS day, array_to_string(list_sort(list(DISTINCT event_type)), '|') AS items FROM events GROUP BY 1, 2",
)
def event_baskets_tumbling(spark: SparkSession, d: str) -> DataFrame:
    days = table(spark, d, "events").select("user_id", F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type")
    return days.groupBy("user_id", "day").agg(F.array_join(F.array_sort(F.collect_set("event_type")), "|").alias("items"))


@query(
    "event_baskets_session",
    """WITH e AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS started, array_to_string(list_sort(list(DISTINCT event_type)), '|') AS items, count(*)::BIGINT AS events FROM s GROUP BY user_id, session""",
)
def event_baskets_session(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    got = e.groupBy("user_id", F.session_window("at", "6 hours").alias("w")).agg(F.array_join(F.array_sort(F.collect_set("event_type")), "|").alias("items"), F.count("*").alias("events"))
    return got.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("started"), "items", "events")


@query(
    "json_item_baskets",
    "SELECT user_id, array_to_string(list_sort(list(DISTINCT json_extract_string(props, '$.k'))), '|') AS items FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY user_id",
)
def json_item_baskets(spark: SparkSession, d: str) -> DataFrame:
    return WORKLOADS["json_items"].baskets(spark, d, staged=False).select(F.col("tid").alias("user_id"), F.array_join("items", "|").alias("items"))


@query(
    "asof_order_event",
    """WITH e AS (SELECT user_id, ts, event_id, event_type FROM events), o AS (SELECT o_orderkey, o_custkey, o_orderdate FROM orders)
SELECT o_orderkey, coalesce(e.event_id, -1) AS event_id, coalesce(e.event_type, '') AS event_type FROM o LEFT JOIN LATERAL (
  SELECT event_id, event_type FROM e WHERE e.user_id = o.o_custkey AND e.ts >= TIMESTAMP '2024-01-01' AND e.ts <= TIMESTAMP '2024-01-01' + INTERVAL (o.o_orderkey % 30) DAY
  ORDER BY e.ts DESC, event_id DESC LIMIT 1) e ON true""",
)
def asof_order_event(spark: SparkSession, d: str) -> DataFrame:
    """Latest event of a customer up to a moment of each order: both sides in one sort per customer, no pair join."""
    start = F.lit("2024-01-01").cast("timestamp_ntz")
    moment = F.expr("timestamp_ntz'2024-01-01' + make_dt_interval(cast(o_orderkey % 30 AS INT))")
    orders = table(spark, d, "orders").select(F.col("o_custkey").alias("u"), moment.alias("t"), F.col("o_orderkey"), F.lit(None).cast("bigint").alias("event_id"), F.lit(None).cast("string").alias("event_type"), F.lit(1).alias("side"))
    events = table(spark, d, "events").where(F.col("ts") >= start).select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(None).cast("bigint").alias("o_orderkey"), "event_id", "event_type", F.lit(0).alias("side"))
    w = Window.partitionBy("u").orderBy("t", "side", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = lambda c: F.last(c, ignorenulls=True).over(w).alias(c)
    return orders.unionByName(events).select("o_orderkey", "side", last("event_id"), last("event_type")).where("side = 1").drop("side").fillna({"event_id": -1, "event_type": ""})


@query(
    "range_promo_baskets",
    """WITH p AS (SELECT i AS promo, DATE '1995-01-01' + (i * 90)::INTEGER AS a, DATE '1995-01-01' + (i * 90 + 13)::INTEGER AS b FROM range(0, 20) t(i)),
x AS (SELECT DISTINCT p.promo, l_orderkey AS tid, p_type AS item FROM p JOIN orders ON o_orderdate::DATE BETWEEN p.a AND p.b JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)
SELECT promo, item, count(*)::BIGINT AS cnt FROM x GROUP BY 1, 2""",
)
def range_promo_baskets(spark: SparkSession, d: str) -> DataFrame:
    """Item counts of orders inside promotion windows: the range join becomes an equi-join on the days of the windows."""
    promos = spark.range(0, 20).select(F.col("id").alias("promo"), F.explode(F.expr("transform(sequence(0, 13), x -> date_add(date'1995-01-01', int(id * 90 + x)))")).alias("day"))
    orders = table(spark, d, "orders").select("o_orderkey", F.col("o_orderdate").cast("date").alias("day"))
    inside = orders.join(F.broadcast(promos), "day").select("promo", F.col("o_orderkey").alias("tid"))  # 280 rows
    return inside.join(WORKLOADS["order_types"].pairs(spark, d), "tid").distinct().groupBy("promo", "item").agg(F.count("*").alias("cnt"))


@query("pool_intersection", f"WITH RECURSIVE {_T5} SELECT itemset FROM local GROUP BY itemset HAVING count(*) = (SELECT count(*) FROM sizes)")
def pool_intersection(spark: SparkSession, d: str) -> DataFrame:
    local = _local(spark, d, "order_types", "5", ChunkPlan.sequential(10)).where("itemset IS NOT NULL").select("chunk_id", display().alias("itemset"))
    parts = [local.where(F.col("chunk_id") == i).select("itemset") for i in range(10)]
    return reduce(DataFrame.intersect, parts)


@query(
    "approx_item_counts",
    f"WITH {sqltext.pairs_cte(WORKLOADS['order_parts'].sql)} SELECT count(*)::BIGINT AS pairs, count(DISTINCT item)::BIGINT AS items, true AS close FROM pairs",
)
def approx_item_counts(spark: SparkSession, d: str) -> DataFrame:
    pairs = to_pairs(WORKLOADS["order_parts"].baskets(spark, d))
    got = pairs.agg(F.count("*").alias("pairs"), F.countDistinct("item").alias("items"), F.approx_count_distinct("item", 0.02).alias("about"))
    return got.select("pairs", "items", (F.abs(F.col("about") / F.col("items") - 1) < 0.08).alias("close"))


@query("frequent_file_extents", _sql("order_brands", "0.5"))
def frequent_file_extents(spark: SparkSession, d: str) -> DataFrame:
    """Chunks of whole files dealt at random: scan 1 has no shuffle."""
    path = f"{shared_folder(spark)}/extents-{uuid.uuid4().hex}"
    track(spark, path)
    files.write_extents(WORKLOADS["order_brands"].baskets(spark, d, staged=False), path, 500)
    baskets = spark.read.parquet(path)
    return two_scan_mine(baskets, _pct("0.5"), extents=files.extent_chunks(spark, path, 10)).displayed()


@query("extent_scan", "SELECT 'lineitem.parquet' AS file, count(*)::BIGINT AS rows FROM lineitem")
def extent_scan(spark: SparkSession, d: str) -> DataFrame:
    return files.extent_rows(spark, f"{d}/lineitem.parquet")


@query(
    "filtered_baskets",
    f"""WITH p AS (SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
  JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE n_regionkey = 1 AND o_totalprice > 50000),
b AS (SELECT tid, count(*) AS len FROM p GROUP BY tid HAVING count(*) BETWEEN 2 AND 6)
SELECT len::BIGINT AS length, count(*)::BIGINT AS baskets, sum(tid)::BIGINT AS tids FROM b GROUP BY len""",
)
def filtered_baskets(spark: SparkSession, d: str) -> DataFrame:
    """Baskets of one region's customers and large orders, kept by length; filters reach the scans."""
    nations = table(spark, d, "nation").where("n_regionkey = 1").select("n_nationkey")
    who = table(spark, d, "customer").join(nations, F.col("c_nationkey") == F.col("n_nationkey"), "left_semi").select("c_custkey")
    orders = table(spark, d, "orders").where("o_totalprice > 50000").join(who, F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("o_orderkey")
    pairs = WORKLOADS["order_brands"].pairs(spark, d).join(orders, F.col("tid") == F.col("o_orderkey"), "left_semi")
    kept = filter_baskets(to_baskets(pairs), 2, 6)
    return kept.groupBy(F.size("items").cast("bigint").alias("length")).agg(F.count("*").alias("baskets"), F.sum("tid").alias("tids"))


@query(
    "chunks_ntile",
    f"""WITH {sqltext.pairs_cte(WORKLOADS["user_day"].sql)}, t AS (SELECT tid, ntile(5) OVER (PARTITION BY tid // 1000 ORDER BY tid) AS tile FROM (SELECT DISTINCT tid FROM pairs))
SELECT tile::BIGINT AS tile, count(*)::BIGINT AS size, min(tid)::BIGINT AS first_tid, max(tid)::BIGINT AS last_tid FROM t GROUP BY tile""",
)
def chunks_ntile(spark: SparkSession, d: str) -> DataFrame:
    """Each user's days in five equal parts in order of time: chunks that all users share in."""
    w = Window.partitionBy(F.floor(F.col("tid") / 1000)).orderBy("tid")
    tiled = WORKLOADS["user_day"].baskets(spark, d, staged=False).select("tid", F.ntile(5).over(w).cast("bigint").alias("tile"))
    return tiled.groupBy("tile").agg(F.count("*").alias("size"), F.min("tid").alias("first_tid"), F.max("tid").alias("last_tid"))


@query(
    "pool_growth",
    f"""WITH RECURSIVE {_T5}, first AS (SELECT itemset, min(chunk) AS chunk FROM local GROUP BY itemset), per AS (SELECT chunk, count(*) AS new FROM first GROUP BY chunk)
SELECT s.chunk::BIGINT AS chunk_id, coalesce(new, 0)::BIGINT AS new_sets, sum(coalesce(new, 0)) OVER (ORDER BY s.chunk)::BIGINT AS pool FROM sizes s LEFT JOIN per ON per.chunk = s.chunk""",
)
def pool_growth(spark: SparkSession, d: str) -> DataFrame:
    """Sets that each chunk adds to the pool of the chunks before it; the window runs over one row per chunk."""
    local = _local(spark, d, "order_types", "5", ChunkPlan.sequential(10))
    first = local.where("itemset IS NOT NULL").groupBy("itemset").agg(F.min("chunk_id").alias("chunk_id")).groupBy("chunk_id").agg(F.count("*").alias("new"))
    per = local.where("itemset IS NULL").select("chunk_id").join(first, "chunk_id", "left").select("chunk_id", F.coalesce("new", F.lit(0)).cast("bigint").alias("new_sets"))
    return per.withColumn("pool", F.sum("new_sets").over(Window.orderBy("chunk_id")))


@query("pool_except", f"WITH RECURSIVE {_T5} SELECT itemset FROM local WHERE chunk = 0 EXCEPT SELECT itemset FROM local WHERE chunk = 9")
def pool_except(spark: SparkSession, d: str) -> DataFrame:
    local = _local(spark, d, "order_types", "5", ChunkPlan.sequential(10)).where("itemset IS NOT NULL").select("chunk_id", display().alias("itemset"))
    part = lambda i: local.where(F.col("chunk_id") == i).select("itemset")
    return part(0).subtract(part(9))


@query(
    "support_map",
    f"{_SETS}, e AS (SELECT x[1] AS item, itemset, cnt FROM s WHERE k = 2) SELECT item, array_to_string(list_sort(list(itemset || '=' || cnt)), ',') AS counts, count(*)::BIGINT AS sets FROM e GROUP BY item",
)
def support_map(spark: SparkSession, d: str) -> DataFrame:
    """Per first item a map from pair to count, shown in order of its keys."""
    pairs = displayed(mined("order_types", "5", ChunkPlan.by_split())(spark, d).itemsets).where("k = 2")
    maps = pairs.groupBy(F.substring_index("itemset", "|", 1).alias("item")).agg(F.map_from_entries(F.collect_list(F.struct("itemset", "cnt"))).alias("m"))
    shown = F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string"))))
    return maps.select("item", F.array_join(shown, ",").alias("counts"), F.size("m").cast("bigint").alias("sets"))


@query(
    "tidlists_sql",
    f"WITH {sqltext.pairs_cte(WORKLOADS['order_types'].sql)} SELECT item, count(*)::BIGINT AS cnt, sum(tid)::BIGINT AS total, min(tid)::BIGINT AS first_tid, max(tid)::BIGINT AS last_tid FROM pairs GROUP BY item",
)
def tidlists_sql(spark: SparkSession, d: str) -> DataFrame:
    """Identifier lists and bit fields as aggregates: both must agree on every item's count."""
    placed = dense_positions(WORKLOADS["order_types"].baskets(spark, d), "tid").select("tid", "pos", F.explode("items").alias("item"))
    lists = placed.groupBy("item").agg(sqlsurface.tidlist("tid").alias("t"))
    bits = placed.groupBy("item", sqlsurface.bitmap_bucket("pos").alias("bucket")).agg(F.bitmap_count(sqlsurface.bitmap("pos")).alias("c")).groupBy("item").agg(F.sum("c").alias("c"))
    both = lists.join(bits, "item").where(F.size("t") == F.col("c"))
    add = F.aggregate("t", F.lit(0).cast("bigint"), lambda x, y: x + y)
    return both.select("item", F.col("c").alias("cnt"), add.alias("total"), F.element_at("t", 1).alias("first_tid"), F.element_at("t", -1).alias("last_tid"))


# Synthetic baskets ---------------------------------------------------------------------------------------------------


@query("synth_small")
def synth_small(spark: SparkSession, d: str) -> DataFrame:
    from twoscan.sources.synthetic import Shape, generate

    baskets = generate(spark, Shape(t=5, i=2, d=2000), seed=42)
    return baskets.groupBy(F.size("items").cast("bigint").alias("length")).agg(F.count("*").alias("baskets"))


@query("synth_levelwise_vs_twoscan", "SELECT 0::BIGINT AS differences")
def synth_levelwise_vs_twoscan(spark: SparkSession, d: str) -> DataFrame:
    from twoscan.operators.checks import differences
    from twoscan.sources.synthetic import Shape, generate

    baskets = stage(generate(spark, Shape(t=10, i=4, d=3000), seed=7), "synth")
    a = two_scan_mine(baskets, _pct("1"), ChunkPlan.sequential(5))
    b = levelwise.mine(baskets, _pct("1"), "bitfield")
    return differences(a.itemsets, b.itemsets).agg(F.count("*").alias("differences"))


@query("synth_chunk_sweep")
def synth_chunk_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Pool and local sets of T10.I4 with 100,000 baskets at 0.75 % against the number of chunks, in all and of two items on."""
    from twoscan.experiments.runs import SHAPES, pool_by_chunks, synth

    rows = pool_by_chunks(synth(spark, SHAPES["T10.I4"], 100_000, 2), "0.75", SWEEP)
    return spark.createDataFrame([Row(**r) for r in rows])


@query("synth_skew_sweep")
def synth_skew_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Chunks in storage order against permuted extents, with basket lengths that drift from 5 to 20 along the table."""
    from twoscan.experiments.runs import skew

    got = skew(spark, 20_000)
    return spark.createDataFrame([Row(dealt=how, n=r["n"], local_sum=r["total"], pool=r["pool"]) for how, rows in got.items() for r in rows])


@query("synth_page_reads")
def synth_page_reads(spark: SparkSession, d: str) -> DataFrame:
    """Scans and page reads of both methods on the six generated shapes, as support falls."""
    from twoscan.experiments.runs import SHAPES, reads, synth

    return spark.createDataFrame([Row(**r) for name, shape in SHAPES.items() for r in reads(synth(spark, shape, 5_000), name, ("2", "0.75", "0.5"))])


def entry(spark: SparkSession, d: str) -> DataFrame:
    """Flagship: frequent part types of orders, two scans over four chunks."""
    return QUERIES["frequent_order_types"](spark, d)
