"""Near copies by exact shingle similarity: SimHash fingerprints and bands of minima propose pairs, whole texts decide.

Texts are collapsed by their digest first, so exact copies cost one row each. The Gray-order index of ``simhash`` finds
fingerprints of 5-word shingles within 2 bits; texts that differ more meet in bands. Each bucket of a band is held
against one of its texts, its leader, and what is then still in different groups of one bucket against each other: but
only pairs whose differences from the leader leave them a chance, by counts and by shingles that both add to it. Nothing
is lost by that. Links are verified before groups are formed, so no group grows by a pair that only looks alike.

Null and empty texts are the same text; like blank ones they have no shingle and are copies of equal texts only. Ties
and repeated rows change nothing, ids may be null or repeat, an empty table gives an empty result, other columns are
ignored, and very long texts are read whole.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from twoscan.llm.components import connected_components
from twoscan.llm.simhash import majority, near_links, shingles
from twoscan.session import sent_if_small, ship, stage, tidied, unstage

WIDTH = 5
#: Least similarity of a link, as a fraction.
LEAST = (4, 5)
#: At similarity 0.8 two texts miss all bands once in 1,500 times; they differ in about 10 of 64 bits, standard deviation 3.
BANDS, ROWS = 14, 4
MOST_BITS = 20
#: Bits within which the Gray-order index proposes fingerprints.
INDEX_BITS = 2
_FACTORS = np.random.default_rng(42).integers(0, 1 << 63, BANDS * ROWS, np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.random.default_rng(43).integers(0, 1 << 63, ROWS, np.uint64) * np.uint64(2) + np.uint64(1)


def digest(text: str) -> Column:
    """Names a text; null and empty ones are the same."""
    return F.unhex(F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary")))


def bands(hashes: list[int]) -> np.ndarray:
    """One key a band from the smallest values of the shingles under ``BANDS * ROWS`` orders."""
    least = np.full(len(_FACTORS), np.iinfo(np.uint64).max, np.uint64)
    values = np.array(hashes, np.uint64)
    for at in range(0, len(values), 2048):
        np.minimum(least, np.multiply.outer(_FACTORS, values[at : at + 2048]).min(axis=1), out=least)
    keys = (least.reshape(BANDS, ROWS) * _MIX).sum(axis=1, dtype=np.uint64)
    keys = (keys ^ (keys >> np.uint64(29))) * _MIX[0] + np.arange(BANDS, dtype=np.uint64)
    return keys.view(np.int64)


def signatures(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """``doc_id, digest, fp, bands`` of whole texts; a text without words has no bands."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            prints, keys = [], []
            for t in b.column(2).cast(pa.binary()):
                hashes = shingles(t.as_py() or b"", WIDTH)
                prints.append(majority(hashes))
                keys.append(bands(hashes) if hashes else np.empty(0, np.int64))
            fp = np.array(prints, np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(fp), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "digest", "fp", "bands"])

    kind = docs.schema[id].dataType.simpleString()
    narrow = docs.select(F.col(id).alias("doc_id"), digest(text).alias("digest"), F.col(text).alias("text"))
    return narrow.mapInArrow(tidied(run), f"doc_id {kind}, digest binary, fp bigint, bands array<bigint>")


def shingle_sets(nodes: DataFrame, docs: DataFrame, text: str = "text") -> DataFrame:
    """``node, n, hashes`` of the texts named by ``nodes(node, digest)``: their distinct shingles, ascending.

    Few texts of a corpus share a bucket with another one, so their names usually are small enough to be broadcast.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = (np.unique(np.array(shingles(t.as_py(), WIDTH), np.uint64)).view(np.int64) for t in b.column(1).cast(pa.binary()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.list_(pa.int64()))], ["node", "hashes"])

    rows = docs.select(digest(text).alias("digest"), F.col(text).alias("text")).join(nodes.select("node", "digest"), "digest")
    sets = rows.select("node", "text").mapInArrow(tidied(run), "node bigint, hashes array<bigint>")
    return sets.groupBy("node").agg(F.first("hashes").alias("hashes")).select("node", F.size("hashes").alias("n"), "hashes")


def _both(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """``pairs(a, b)`` with the distinct shingles of both ends: ``m, x`` of a and ``n, y`` of b, and how many they share."""
    wanted = sets.join(pairs.select(F.col("b").alias("node")).distinct(), "node", "left_semi")
    left = pairs.join(sets.select(F.col("node").alias("a"), F.col("n").alias("m"), F.col("hashes").alias("x")), "a")
    met = left.join(wanted.select(F.col("node").alias("b"), "n", F.col("hashes").alias("y")), "b")
    return met.withColumn("both", F.size(F.array_intersect("x", "y")))


def _enough(both: str = "both", m: str = "m", n: str = "n") -> Column:
    return F.col(both) * LEAST[1] >= (F.col(m) + F.col(n) - F.col(both)) * LEAST[0]


def _possible(common: Column | None = None) -> Column:
    """Whether two texts, each known by what it adds to and lacks of a third one, can be similar enough.

    ``common``: added shingles that they share, none if None. Of what either lacks the smaller number is shared at most.
    With w shingles in the third text, a added and l lacking ones: (q - p) w + (p + q) (shared) >= q (l + l') + p (a + a').
    """
    p, q = LEAST
    shared = F.least("a_lacks", "b_lacks")
    shared = shared if common is None else shared + common
    return F.col("whole") * (q - p) + shared * (p + q) >= (F.col("a_lacks") + F.col("b_lacks")) * q + (F.col("a_adds") + F.col("b_adds")) * p


def index_pairs(nodes: DataFrame) -> DataFrame:
    """Pairs of nodes that the Gray-order index proposes; of texts with one fingerprint each with the first of them."""
    real = nodes.where(F.size("bands") > 0)
    heads = stage(real.groupBy("fp").agg(F.min("node").alias("head")), "print-heads")
    links = stage(near_links(heads, INDEX_BITS), "print-links")
    across = links.join(heads.select(F.col("fp").alias("u"), F.col("head").alias("a")), "u").join(heads.select(F.col("fp").alias("v"), F.col("head").alias("b")), "v")
    inside = real.join(heads, "fp").where("node <> head").select(F.col("node").alias("a"), F.col("head").alias("b"))
    return across.select("a", "b").unionByName(inside)


def _near(a: str, b: str) -> Column:
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b))) <= MOST_BITS


def _last_pairs(open_: DataFrame, met: DataFrame) -> DataFrame:
    """Pairs of texts of different groups in one bucket that may be similar, by how both differ from the bucket's leader.

    Texts too far from their leader meet all others within the bits. Of the rest a pair needs either few enough
    differences altogether, or some of the shingles that both add to the leader; these are rare and found by a join.
    """
    facts = met.select(F.col("a").alias("node"), F.col("b").alias("leader"), (F.col("m") - F.col("both")).alias("adds"), (F.col("n") - F.col("both")).alias("lacks"), F.col("n").alias("whole"))
    known = open_.join(facts, ["node", "leader"], "left")
    for c in ("adds", "lacks"):  # a leader does not differ from itself
        known = known.withColumn(c, F.when(F.col("node") == F.col("leader"), 0).otherwise(F.col(c)))
    known = stage(known, "open-facts")
    side = lambda df, x, *keys: df.select(*keys, *[F.col(c).alias(f"{x}_{c}") for c in ("node", "fp", "component", "adds", "lacks")])
    apart = (F.col("a_component") < F.col("b_component")) & _near("a_fp", "b_fp")
    a = side(known, "a", "key", "whole")
    strange = F.col("a_adds").isNull() | F.col("b_adds").isNull()
    b = side(known, "b", "key")
    whole = known.where("whole IS NOT NULL").groupBy("key").agg(F.max("whole").alias("whole"))
    inside = a.drop("whole").join(whole, "key", "left").join(b, "key").where(apart & (strange | _possible()))
    across = _adding_alike(known, met, side, apart)
    return inside.select(F.col("a_node").alias("a"), F.col("b_node").alias("b")).unionByName(across).distinct()


def _adding_alike(known: DataFrame, met: DataFrame, side: Callable, apart: Column) -> DataFrame:
    """Pairs that share enough of what both add to their leader.

    How many a text must share at least follows from how the others of its leader differ; what all of them add, because
    the leader is an odd copy, is then too little. So texts meet by the rarest of their shared shingles only, as many as
    leave less than that number out.
    """
    p, q = LEAST
    home = known.where("node = leader").select("leader", F.col("component").alias("home")).distinct()
    nodes = known.where("adds IS NOT NULL").select("leader", "node", "fp", "component", "adds", "lacks", "whole").distinct()
    nodes = stage(nodes.join(home, "leader").withColumn("at_home", F.col("component") == F.col("home")).drop("home"), "open-nodes")
    tokens = met.select(F.col("a").alias("node"), F.col("b").alias("leader"), F.explode("fresh").alias("token")).join(nodes.select("node", "leader", "component"), ["node", "leader"])
    often = tokens.groupBy("leader", "token").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count("*").alias("often")).where("low < high")
    held = stage(tokens.select("node", "leader", "token").join(often.select("leader", "token", "often"), ["leader", "token"]), "added-shingles")
    # Texts of the leader's group meet others only; of those that lack as many, the one that adds least asks for least.
    mine = nodes.where("adds > 0").select("leader", "at_home", "lacks").distinct()
    theirs = nodes.where("adds > 0").groupBy("leader", F.col("at_home").alias("their_home"), F.col("lacks").alias("their_lacks")).agg(F.min("adds").alias("their_adds"))
    asks = (F.col("lacks") + F.col("their_lacks")) * q + F.col("their_adds") * p - F.least("lacks", "their_lacks") * (p + q)
    asked = mine.join(theirs, "leader").where(~(F.col("at_home") & F.col("their_home"))).groupBy("leader", "at_home", "lacks").agg(F.min(asks).alias("asks"))
    need = F.greatest(F.lit(1), F.ceil((F.col("adds") * p + F.col("asks") - F.col("whole") * (q - p)) / F.lit(float(p + q)))).cast("int")
    able = nodes.join(held.groupBy("leader", "node").agg(F.count("*").cast("int").alias("shares")), ["leader", "node"])
    able = able.join(asked, ["leader", "at_home", "lacks"]).withColumn("most", F.col("shares") - need + 1).where("most > 0")
    rarest = Window.partitionBy("leader", "node").orderBy("often", "token")
    kept = held.join(able, ["leader", "node"]).withColumn("place", F.row_number().over(rarest)).where("place <= most")
    kept = stage(kept.select("leader", "token", "node", "fp", "component", "adds", "lacks", "whole", "shares"), "rarest-shingles")
    two = side(kept, "a", "leader", "token", "whole", F.col("shares").alias("a_shares")).join(side(kept, "b", "leader", "token", F.col("shares").alias("b_shares")), ["leader", "token"])
    met_in = two.where(apart & _possible(F.least("a_shares", "b_shares")))
    return met_in.select(F.col("a_node").alias("a"), F.col("b_node").alias("b")).distinct()


def _leaders(shared: DataFrame) -> DataFrame:
    """``key, leader, led``: each bucket's text next to the bits that most fingerprints of the bucket have, and its own bits.

    Copies that were changed in different places agree on the bits of the text they come from; of several texts with such
    bits the one that meets most others is least changed.
    """
    bit = lambda i: F.shiftrightunsigned("fp", i).bitwiseAND(F.lit(1))
    counts = shared.groupBy("key").agg(F.count("*").alias("n"), *[F.sum(bit(i)).alias(f"s{i}") for i in range(64)])
    most = reduce(Column.bitwiseOR, [F.when(F.col(f"s{i}") * 2 > F.col("n"), F.lit(1 << i if i < 63 else -(1 << 63)).cast("bigint")).otherwise(0) for i in range(64)])
    far = F.bit_count(F.col("fp").bitwiseXOR(F.col("most")))
    next_ = shared.join(counts.select("key", most.alias("most")), "key").groupBy("key").agg(F.min(F.struct(far.alias("far"), (-F.col("weight")).alias("met"), "node", "fp")).alias("next"))
    return next_.select("key", F.col("next.node").alias("leader"), F.col("next.fp").alias("led"))


def groups(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """One row per different text: ``node, digest, least`` (its smallest id), ``rows`` and the ``component`` of its near copies."""
    prints = stage(signatures(docs, text, id), "signatures")
    one = prints.groupBy("digest").agg(F.min("doc_id").alias("least"), F.count("*").alias("rows"), F.first("fp").alias("fp"), F.first("bands").alias("bands"))
    nodes = stage(one.withColumn("node", F.monotonically_increasing_id()), "nodes")
    unstage(prints)
    every = stage(nodes.select("node", "fp", F.explode("bands").alias("key")), "buckets")
    shared = stage(every.join(every.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"), "key"), "shared")
    unstage(every)
    weighed = stage(shared.join(shared.groupBy("node").agg(F.sum("n").alias("weight")), "node").drop("n"), "weighed")
    placed = stage(weighed.drop("weight").join(_leaders(weighed), "key"), "placed")
    unstage(shared, weighed)
    led = placed.where((F.col("node") != F.col("leader")) & _near("fp", "led")).select(F.col("node").alias("a"), F.col("leader").alias("b"))
    first = stage(index_pairs(nodes).unionByName(led).distinct(), "first-pairs")
    ends = first.select(F.col("a").alias("node")).unionByName(first.select(F.col("b").alias("node"))).unionByName(placed.select("node")).distinct()
    wanted = sent_if_small(stage(nodes.join(ends, "node").select("node", "digest"), "wanted"))
    sets = stage(shingle_sets(wanted, docs, text), "sets")
    met = stage(_both(first, sets).select("a", "b", "m", "n", "both", F.array_except("x", "y").alias("fresh")), "met")
    links = met.where(_enough()).select(F.col("a").alias("u"), F.col("b").alias("v"))
    found = stage(connected_components(links), "found")

    # What is left are buckets that hold texts of different groups.
    now = stage(placed.drop("led").join(found, "node", "left").select("key", "node", "fp", "leader", F.coalesce("component", "node").alias("component")), "placed-now")
    mixed = now.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("key")
    last = stage(_last_pairs(stage(now.join(mixed, "key"), "open"), met), "last-pairs")
    more = stage(_both(last, sets).where(_enough()).select(F.col("a").alias("u"), F.col("b").alias("v")), "more-links")
    whole = stage(connected_components(links.unionByName(more)), "whole")
    unstage(placed, first, sets, met, found, now, last, more)
    return nodes.join(whole, "node", "left").select("node", "digest", "least", "rows", F.coalesce("component", "node").alias("component"))
