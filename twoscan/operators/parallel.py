"""Shared-nothing form in four phases: local mining, exchange of sets, local counting, sums at the owners.

Only sets and counts cross between nodes, never baskets. A node is a column here; on a cluster it is an executor, and
the exchange of sets is one aggregate plus a broadcast, the exchange of counts a hash shuffle to the owning partition.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twoscan.functions.exact import Ratio, least_count, ratio
from twoscan.operators import merge, phase1, recount
from twoscan.operators.chunking import dense_positions
from twoscan.operators.miner import MiningResult, ScanLedger
from twoscan.session import stage


def place(baskets: DataFrame, nodes: int, chunks_per_node: int = 1) -> DataFrame:
    """Equal shares round robin over nodes, then over each node's chunks; ``chunk_id = node * chunks_per_node + sub``."""
    numbered = dense_positions(baskets, "tid")
    node = (F.col("pos") % nodes).cast("int")
    sub = (F.floor(F.col("pos") / nodes) % chunks_per_node).cast("int")
    return stage(numbered.withColumn("node_id", node).withColumn("chunk_id", F.col("node_id") * chunks_per_node + sub), "nodes")


def mine_parallel(baskets: DataFrame, min_support: Ratio, nodes: int, chunks_per_node: int = 1, tids: str = "auto", strategy: str = "kernel") -> MiningResult:
    share, ledger = ratio(min_support), ScanLedger()
    placed = place(baskets, nodes, chunks_per_node)
    local = stage(phase1.mine_chunks(placed, share, kind=tids), "node-local")
    ledger.read("phase 1")
    totals = merge.chunk_totals(local)
    pool = stage(merge.with_bounds(merge.merge_local(local), totals, share), "node-pool")
    done = pool.where("status = 'resolved'").select("itemset", "k", F.col("cum_count").alias("cnt"))
    counted = None
    if pool.where("status = 'open'").limit(1).count():
        counted = stage(recount.count_candidates(placed, pool.where("status = 'open'"), strategy), "node-counts")
        ledger.read("phase 3")
        done = done.unionByName(counted.select("itemset", "k", "cnt"))
    need = max(1, least_count(share, totals.baskets))
    final = done.where(F.col("cnt") >= need).withColumn("support", F.col("cnt") / F.lit(max(1, totals.baskets)))
    return MiningResult(final, totals.baskets, need, ledger, local, pool, counted)


def exchange_volume(result: MiningResult, nodes: int, chunks_per_node: int = 1) -> DataFrame:
    """Rows that cross: local sets sent to every other node; counts of open sets sent to all nodes or to one owner."""
    per_node = result.local.where("itemset IS NOT NULL").select(F.floor(F.col("chunk_id") / chunks_per_node).alias("node"), "itemset").distinct()
    sets = per_node.agg(F.count("*").alias("sets"))
    left = result.pool.agg(F.count(F.when(F.col("status") == "open", 1)).alias("open"), F.count("*").alias("pool"))
    n = F.lit(nodes).cast("bigint")
    return sets.crossJoin(left).select(
        n.alias("nodes"),
        "pool",
        (F.col("sets") * (n - 1)).alias("set_rows"),
        (F.col("open") * n * (n - 1)).alias("count_rows_all"),
        (F.col("open") * (n - 1)).alias("count_rows_owner"),
    )
