"""Embedding near-dedup: a hierarchical navigable small-world graph per shard, every shard queried, links verified.

Only vectors of equal, non-null labels are compared. Exact copies are one node with a count. A label's nodes are dealt
into shards of bounded size; each shard's graph is built once and kept as a table row; then every two shards of a label
meet once, the nodes of one as queries to the graph of the other, and a pair found counts for both ends. Each meeting is
audited: the links of some of its queries are counted exactly, and the beams of all widen until none of those is missed,
beyond a width by reading the shard. A beam all of whose members pass the threshold widens for itself. Cosines are taken
in double precision. ``audit=1`` audits every query: then no link at all is missed.

Vectors that are null, zero, or hold null or non-finite components, and vectors with a null id or label link with
nothing. Repeated rows and repeated ids count as further vectors; an empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twoscan.llm.components import connected_components, roots_of
from twoscan.session import ship, stage, unstage

SHARD = 16_384
#: Shards of queries that one task meets with one graph.
PARTNERS = 8
#: Least number and least share of a shard's queries that the audit of a shard pair counts exactly.
AUDIT_ROWS, AUDIT_SHARE = 512, 0.02
#: Beams wider than this cost more than reading the whole shard once.
WIDEST = 512


class SmallWorld:
    """Layers of links over unit vectors; upper layers hold ever fewer nodes and lead to an entry of the lowest.

    Nodes come in batches that double: a batch searches the graph as it stands, its members see each other by one matrix
    product, and all of them choose their links at once.
    """

    def __init__(self, unit: np.ndarray, links: int = 12, beam: int = 32, seed: int = 11, batch: int = 512) -> None:
        self.unit, self.links = np.ascontiguousarray(unit, np.float32), links
        n = len(unit)
        level = np.floor(-np.log(1 - np.random.default_rng(seed).random(n)) / np.log(links)).astype(int)
        order = np.argsort(-level, kind="stable")  # the top node comes first and stays the entry
        self.entry = int(order[0])
        self.layers = [np.full((n, 2 * links if k == 0 else links), -1, np.int32) for k in range(level[self.entry] + 1)]
        done = 1
        while done < n:
            new = order[done : done + min(batch, done)]
            near = np.full(len(new), self.entry)
            for k in range(len(self.layers) - 1, -1, -1):
                here = level[new] >= k
                ids, sims = self._search(self.unit[new], near, beam if here.any() else 1, k)
                near = ids[np.arange(len(new)), sims.argmax(axis=1)]
                own = new[here]
                if not len(own):
                    continue
                peers = self.unit[own] @ self.unit[own].T
                peers[np.triu_indices(len(own))] = -2.0
                most = min(beam, len(own))
                best = np.argpartition(-peers, most - 1, axis=1)[:, :most]
                among = np.take_along_axis(peers, best, axis=1)
                self._attach(own, np.hstack((ids[here], np.where(among > -2, own[best], -1))), np.hstack((sims[here], among)), k)
            done += len(new)
        self._bridge()

    def _pick(self, ids: np.ndarray, sims: np.ndarray, most: int) -> np.ndarray:
        """Per row, near nodes that are not better reached over one picked before; filled up with the nearest others."""
        wide = min(ids.shape[1], 3 * most)
        order = np.argsort(np.where(ids >= 0, -sims, 3.0), axis=1, kind="stable")[:, :wide]
        ids, sims = np.take_along_axis(ids, order, axis=1), np.take_along_axis(sims, order, axis=1)
        real = ids >= 0
        if wide <= most:
            return np.where(real, ids, -1)
        kept = np.zeros(ids.shape, bool)
        for at in range(0, len(ids), 256):
            rows = slice(at, at + 256)
            v = self.unit[np.maximum(ids[rows], 0)]
            between = v @ v.transpose(0, 2, 1)
            cover, count = np.full(ids[rows].shape, -2.0, np.float32), np.zeros(len(v), int)
            for c in range(wide):
                ok = real[rows, c] & (cover[:, c] < sims[rows, c]) & (count < most)
                kept[rows, c] = ok
                count += ok
                np.maximum(cover, between[:, c, :], out=cover, where=ok[:, None])
        rank = np.arange(wide) + np.where(kept, 0, wide) + np.where(real, 0, 2 * wide)
        first = np.argsort(rank, axis=1)[:, :most]
        return np.where(np.take_along_axis(real, first, axis=1), np.take_along_axis(ids, first, axis=1), -1)

    def _attach(self, own: np.ndarray, ids: np.ndarray, sims: np.ndarray, k: int) -> None:
        """Links of new nodes, and from what they link to back to them."""
        layer = self.layers[k]
        width = layer.shape[1]
        got = self._pick(ids, sims, self.links)
        layer[own, : got.shape[1]] = got
        i, j = np.nonzero(got >= 0)
        if not len(i):
            return
        target, source = got[i, j], own[i]
        sim = np.einsum("ij,ij->i", self.unit[target], self.unit[source])
        order = np.lexsort((-sim, target))
        target, source = target[order], source[order]
        heads = np.flatnonzero(np.append(True, target[1:] != target[:-1]))
        place = np.arange(len(target)) - np.repeat(heads, np.diff(np.append(heads, len(target))))
        near = place < width  # a node keeps no more links than that, so only the nearest new ones matter
        hosts = target[heads]
        row = np.repeat(np.arange(len(hosts)), np.diff(np.append(heads, len(target))))
        more = np.full((len(hosts), int(place[near].max()) + 1), -1, np.int32)
        more[row[near], place[near]] = source[near]
        both = np.hstack((layer[hosts], more))
        held = (both >= 0).sum(axis=1)
        tight = held > width
        roomy = np.argsort(both < 0, axis=1, kind="stable")[:, :width]
        layer[hosts[~tight]] = np.take_along_axis(both, roomy, axis=1)[~tight]
        for at in range(0, int(tight.sum()), 1024):
            some = np.flatnonzero(tight)[at : at + 1024]
            s = np.einsum("ijd,id->ij", self.unit[np.maximum(both[some], 0)], self.unit[hosts[some]])
            layer[hosts[some]] = self._pick(both[some], s, width)

    def _bridge(self) -> None:
        """Make all nodes of the lowest layer reachable: what is not hangs, in a chain, on the nearest node that is."""
        reach = self._reached()
        lost, there = np.flatnonzero(~reach), np.flatnonzero(reach)
        if not len(lost):
            return
        host = np.concatenate([there[(self.unit[lost[at : at + 256]] @ self.unit[there].T).argmax(axis=1)] for at in range(0, len(lost), 256)])
        order = np.argsort(host, kind="stable")
        lost, host = lost[order], host[order]
        same = np.append(False, host[1:] == host[:-1])
        before = np.where(same, np.append(-1, lost[:-1]), host)
        extra = np.full((len(self.unit), 1), -1, np.int32)
        extra[before, 0] = lost
        self.layers[0] = np.hstack((self.layers[0], extra))

    def _reached(self) -> np.ndarray:
        low = self.layers[0]
        seen = np.zeros(len(self.unit), bool)
        seen[self.entry] = True
        front = np.array([self.entry])
        while len(front):
            nxt = np.unique(low[front])
            nxt = nxt[nxt >= 0]
            front = nxt[~seen[nxt]]
            seen[front] = True
        return seen

    def _search(self, queries: np.ndarray, entry: np.ndarray, beam: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Beams of all queries at once, in no order; -1 fills beams that found fewer nodes."""
        layer, unit, m = self.layers[k], self.unit, len(queries)
        deg = layer.shape[1]
        ids = np.full((m, beam), -1, np.int64)
        sims = np.full((m, beam), -2.0, np.float32)
        ids[:, 0], sims[:, 0] = entry, np.einsum("ij,ij->i", queries, unit[entry])
        open_ = np.zeros((m, beam), bool)
        open_[:, 0] = True
        seen = np.full((m, len(unit)), -1, np.int16)  # the column by which a node came up, so that one of two equal ones stays
        seen[np.arange(m), entry] = 0
        live = np.arange(m)
        step = max(1, beam // 8)  # wide beams follow several of their best open nodes at once
        while len(live):
            rank = np.where(open_[live], sims[live], -3.0)
            pick = rank.argmax(axis=1)[:, None] if step == 1 else np.argpartition(-rank, step - 1, axis=1)[:, :step]
            follow = np.take_along_axis(open_[live], pick, axis=1)
            open_[live[:, None], pick] = False
            new = np.where(follow[:, :, None], layer[np.maximum(0, ids[live[:, None], pick])], -1).reshape(len(live), step * deg)
            at, col = np.nonzero((new >= 0) & (seen[live[:, None], new] < 0))
            node = new[at, col]
            seen[live[at], node] = col
            first = seen[live[at], node] == col
            at, node = at[first], node[first]
            s = np.einsum("ij,ij->i", queries[live[at]], unit[node])
            # what does not pass the worst of a full beam need not be sorted in
            worst = sims[live].min(axis=1)
            good = s > worst[at]
            at, node, s = at[good], node[good], s[good]
            if len(at):
                count = np.bincount(at, minlength=len(live))
                place = np.arange(len(at)) - np.repeat(np.cumsum(count) - count, count)
                wide = int(count.max())
                more_ids, more_sims = np.full((len(live), wide), -1, np.int64), np.full((len(live), wide), -2.0, np.float32)
                more_ids[at, place], more_sims[at, place] = node, s
                all_sims = np.hstack((sims[live], more_sims))
                best = np.argpartition(-all_sims, beam - 1, axis=1)[:, :beam]
                ids[live] = np.take_along_axis(np.hstack((ids[live], more_ids)), best, axis=1)
                open_[live] = np.take_along_axis(np.hstack((open_[live], more_ids >= 0)), best, axis=1)
                sims[live] = np.take_along_axis(all_sims, best, axis=1)
            live = live[open_[live].any(axis=1)]
        return ids, sims

    def beams(self, queries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        near, queries = np.full(len(queries), self.entry), np.ascontiguousarray(queries, np.float32)
        for k in range(len(self.layers) - 1, 0, -1):
            near = self._search(queries, near, 1, k)[0][:, 0]
        return self._search(queries, near, min(beam, len(self.unit)), 0)


class Shard:
    """A shard's vectors and graph, as one pickled cell; ``found`` searches it."""

    def __init__(self, raw: np.ndarray, node: np.ndarray, copies: np.ndarray, world: SmallWorld | None) -> None:
        self.raw, self.node, self.copies = raw, node, copies
        self.layers, self.entry = (world.layers, world.entry) if world else (None, 0)

    def opened(self) -> Shard:
        self.vectors = self.raw.astype(np.float64)
        self.norms = np.sqrt(np.einsum("ij,ij->i", self.vectors, self.vectors))
        if self.layers is not None:
            self.world = SmallWorld.__new__(SmallWorld)
            self.world.unit, self.world.layers, self.world.entry = (self.vectors / self.norms[:, None]).astype(np.float32), self.layers, self.entry
        return self

    def scan(self, queries: Shard, which: np.ndarray, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Links of some queries by reading the whole shard."""
        for at in range(0, len(which), 256):
            q = which[at : at + 256]
            i, node = np.nonzero((queries.vectors[q] @ self.vectors.T) / (queries.norms[q, None] * self.norms) >= least)
            yield q[i], node

    def walk(self, queries: Shard, which: np.ndarray, least: float, width: int, block: int = 1024) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Links that beams of a width find, block by block, and the queries whose whole beam passes: they may have more."""
        for at in range(0, len(which), block):
            q = which[at : at + block]
            ids, _ = self.world.beams(queries.vectors[q] / queries.norms[q, None], width)
            i, j = np.nonzero(ids >= 0)
            node = ids[i, j]
            cos = np.einsum("ij,ij->i", queries.vectors[q[i]], self.vectors[node]) / (queries.norms[q[i]] * self.norms[node])
            good = cos >= least
            i, node = i[good], node[good]
            full = np.bincount(i, minlength=len(q)) >= width
            keep = ~full[i]
            yield q[i[keep]], node[keep], q[full]

    def found(self, queries: Shard, least: float, audit: float = AUDIT_SHARE, beam: int = 32) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
        """(query, node) positions with a verified cosine of ``least`` or more, and the queries scanned, once walks are over.

        The audit counts the links of evenly spaced queries exactly. Beams of all queries of the shard pair widen until
        no audited link is missed; beams wider than ``WIDEST`` become a reading of the whole shard. ``audit=1``
        audits every query.
        """
        m = len(queries.node)
        every = np.arange(m)
        n_audit = min(m, max(AUDIT_ROWS, int(np.ceil(audit * m))))
        audited = np.unique(np.linspace(0, m - 1, n_audit).astype(int))
        want = np.zeros(m, np.int64)
        for q, _ in self.scan(queries, audited, least):
            want += np.bincount(q, minlength=m)
        todo, width = every, beam
        while width <= WIDEST and width < len(self.node):
            # a trial of the audited queries first: if they pass, their width does for all
            have, wide = np.zeros(m, np.int64), []
            for q, _, full in self.walk(queries, audited, least, width):
                have += np.bincount(q, minlength=m)
                wide.append(full)
            short = have < want
            short[np.concatenate(wide)] = False
            if not short.any():
                wide = []
                for q, node, full in self.walk(queries, todo, least, width):
                    yield q, node, None
                    wide.append(full)
                todo = np.concatenate(wide)
                audited = np.intersect1d(audited, todo)
                if not len(todo):
                    return
            width *= 4
        for q, node in self.scan(queries, todo, least):
            yield q, node, todo

    def met(self, queries: Shard, least: float, audit: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Nodes of both shards, links of each found here, and the smallest position each is linked with over others."""
        same = queries is self
        shift = 0 if same else len(self.node)
        nodes, copies = (self.node, self.copies) if same else (np.concatenate((self.node, queries.node)), np.concatenate((self.copies, queries.copies)))
        n = len(nodes)
        root, links, keys, scanned = np.arange(n), np.zeros(n), [np.empty(0, np.int64)], None
        credit = lambda a, b: np.bincount(a, copies[b], n)

        def one_sided() -> tuple[np.ndarray, np.ndarray]:
            """Walks of the shard's own nodes: what only one end has found counts for the other, too, unless it is scanned."""
            key = np.unique(np.concatenate(keys))
            q, node = key // n, key % n
            back = node * n + q
            lone = ~np.isin(back, key)
            if scanned is not None:
                lone &= ~scanned[node]
            return key, credit(q, node) + credit(node[lone], q[lone])

        for q, node, whole in self.found(queries, least, audit):
            q = q + shift
            if same:
                q, node = q[q != node], node[q != node]
                if whole is None:
                    keys.append(q * n + node)
                else:
                    if scanned is None:
                        scanned = np.zeros(n, bool)
                        scanned[whole] = True
                        key, more = one_sided()
                        links += more
                    lone = ~scanned[node] & ~np.isin(node * n + q, key)
                    links += credit(q, node) + credit(node[lone], q[lone])
            else:
                links += credit(q, node) + credit(node, q)
            if len(q):
                root = roots_of(np.concatenate((np.arange(n), q)), np.concatenate((root, node)), n)
        if same and scanned is None:
            links += one_sided()[1]
        return nodes, np.rint(links).astype(np.int64), root


def _valid(label: Column, vector: Column, id: Column) -> Column:
    number = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    return label.isNotNull() & id.isNotNull() & vector.isNotNull() & F.coalesce(F.forall(vector, number), F.lit(False)) & F.exists(vector, lambda x: x != 0)


def near_duplicates(vectors: DataFrame, id: str = "vec_id", vector: str = "embedding", label: str = "label", least: float = 0.98, shard: int = SHARD, audit: float = AUDIT_SHARE) -> DataFrame:
    """One row per vector: ``vec_id, n_links, component_id, kept``."""
    spark = vectors.sparkSession
    ship(spark)
    rows = vectors.select(F.col(id).alias("vec_id"), F.col(label).alias("label"), F.col(vector).alias("v"))
    nodes = rows.where(_valid(F.col("label"), F.col("v"), F.col("vec_id"))).groupBy("label", "v").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"))
    nodes = stage(nodes.withColumn("dim", F.size("v")).withColumn("node", F.monotonically_increasing_id()), "vectors")
    sizes = nodes.groupBy("label", "dim").agg(F.ceil(F.count("*") / F.lit(float(shard))).cast("int").alias("shards"))
    dealt = nodes.join(sizes, ["label", "dim"]).withColumn("shard", F.pmod(F.xxhash64("node"), F.col("shards")).cast("int"))
    kind = dict(vectors.dtypes)[label]
    name = ["label", "dim", "shards", "shard"]

    def build(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values("node")
        raw = np.vstack(p["v"].to_numpy())
        wide = raw.astype(np.float64)
        world = SmallWorld(wide / np.sqrt(np.einsum("ij,ij->i", wide, wide))[:, None])
        node, copies = p["node"].to_numpy(), p["copies"].to_numpy()
        cells = {"graph": [pickle.dumps(Shard(raw, node, copies, world))], "queries": [pickle.dumps(Shard(raw, node, copies, None))]}
        return pd.DataFrame({**{c: p[c].iloc[:1] for c in name}, **cells})

    shape = f"label {kind}, dim int, shards int, shard int, graph binary, queries binary"
    graphs = stage(dealt.select(*name, "node", "v", "copies").groupBy(*name).applyInPandas(build, shape), "graphs")
    # Each unordered pair of shards meets once. A graph travels once per PARTNERS shards of queries, these once per graph.
    last = F.floor((F.col("shards") - 1) / PARTNERS).cast("int")
    left = graphs.select("label", "dim", F.col("shard").alias("i"), F.explode(F.sequence(F.floor(F.col("shard") / PARTNERS).cast("int"), last)).alias("g"), "graph")
    right = graphs.select("label", "dim", F.explode(F.sequence(F.lit(0), F.col("shard"))).alias("i"), F.floor(F.col("shard") / PARTNERS).cast("int").alias("g"), "shard", "queries")

    def search(graph: pd.DataFrame, partners: pd.DataFrame) -> pd.DataFrame:
        parts = []
        if len(graph):
            a, i = pickle.loads(graph["graph"].iloc[0]).opened(), graph["i"].iloc[0]
            for j, cell in zip(partners["shard"], partners["queries"]):
                nodes, links, root = a.met(a if i == j else pickle.loads(cell).opened(), least, audit)
                moved, some = np.flatnonzero(root != np.arange(len(root))), np.flatnonzero(links)
                parts.append(pd.DataFrame({"u": nodes[some], "v": nodes[some], "links": links[some]}))
                parts.append(pd.DataFrame({"u": nodes[moved], "v": nodes[root[moved]], "links": 0}))
        return pd.concat(parts, ignore_index=True) if parts else pd.DataFrame({"u": [], "v": [], "links": []}, dtype="int64")

    by = ["label", "dim", "i", "g"]
    met = left.groupBy(*by).cogroup(right.groupBy(*by)).applyInPandas(search, "u bigint, v bigint, links bigint")
    found = stage(met, "vector-links")
    unstage(graphs)
    links = found.groupBy(F.col("u").alias("node")).agg(F.sum("links").alias("links"))
    parts = connected_components(found.where("u <> v").select("u", "v"))
    named = parts.join(nodes.select("node", "rep"), "node")
    least_of = stage(named.groupBy("component").agg(F.min("rep").alias("component_id")), "vector-least")
    moved = named.join(least_of, "component").select("node", "component_id")
    about = nodes.join(links, "node", "left").join(moved, "node", "left").select("label", "v", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component_id", "rep").alias("component_id"))
    about = stage(about, "vector-facts")
    unstage(found, nodes, least_of)
    out = rows.join(about, ["label", "v"], "left")
    named = F.col("vec_id").isNotNull()
    whole = F.when(named, F.coalesce("component_id", "vec_id"))
    return out.select("vec_id", F.when(named, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("bigint").alias("n_links"), whole.alias("component_id"), (F.col("vec_id") == whole).alias("kept"))


OP1_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
  WHERE label IS NOT NULL AND vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id
  WHERE list_inner_product(a.e, b.e) / (sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))) >= 0.98),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a),
n AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT vec_id, coalesce(n, 0)::BIGINT AS n_links, least(vec_id, coalesce(m, vec_id)) AS component_id,
       vec_id = least(vec_id, coalesce(m, vec_id)) AS kept
FROM embeddings LEFT JOIN c ON vec_id = c.a LEFT JOIN n ON vec_id = n.a
"""
