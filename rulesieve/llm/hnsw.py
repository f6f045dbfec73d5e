"""Embedding near-dedup over hierarchical navigable small-world graphs, one graph a shard.

Equal vectors of a label meet as one representative. The representatives of a label are dealt to shards of
bounded size, every shard gets a graph, and every representative queries every shard of its label. A query's
beam widens until its worst entry lies below the threshold (beyond a share of the shard it is a scan), and a shard's
starting beam widens until audited queries find enough of all their true neighbours, as brute force has them. Found pairs are verified by cosine in double precision from
the given components, and linked representatives are united.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components, and vectors without a
label, link with nothing and are kept; vectors of different lengths never link; vec_id is a key, so rows that
repeat one with the same vector give equal rows and count once, and of different vectors under one vec_id the
smallest (by label, length, components) stands for all; a null vec_id links with nothing and has a null component;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import connected_components, cut

COSINE = 0.93
SHARD = 8192
LINKS = 12
BEAM = 48
BUILD_BEAM = 48
RECALL = 0.995
AUDITS = 256
#: A beam over this share of a shard turns into a scan of the shard, which is one matrix product.
SCAN_SHARE = 0.05
#: Single precision finds pairs this much below the threshold; double precision decides.
SLACK = 1e-4


class Graph:
    """A layered proximity graph over unit vectors; searches run many queries in lockstep."""

    def __init__(self, vecs: np.ndarray, links: int = LINKS, beam: int = BUILD_BEAM, seed: int = 42) -> None:
        self.vecs = np.ascontiguousarray(vecs, np.float32)
        n = len(vecs)
        rng = np.random.default_rng(seed)
        levels = np.minimum((-np.log(rng.random(n) + 1e-12) / np.log(links)).astype(int), 6)
        order = np.argsort(-levels, kind="stable")
        self.layers: list[np.ndarray] = []
        self.entry = int(order[0]) if n else -1
        for level in range(int(levels.max(initial=0)), -1, -1):
            members = order[levels[order] >= level]
            width = 2 * links if level == 0 else links
            self.layers.append(self._build(members, width, beam))

    def _build(self, members: np.ndarray, width: int, beam: int) -> np.ndarray:
        """Neighbour lists of one layer; members enter in growing batches and are linked both ways."""
        nbr = np.full((len(self.vecs), width), -1, np.int32)
        self.layers.append(nbr)
        done = 1
        try:
            while done < len(members):
                batch = members[done : done + max(1, min(done, 256))]
                seen = members[:done]
                if done <= 512:
                    sims = self.vecs[batch] @ self.vecs[seen].T
                    k = min(beam, done)
                    top = np.argpartition(-sims, k - 1, axis=1)[:, :k]
                    ids, val = seen[top], np.take_along_axis(sims, top, 1)
                else:
                    ids, val = self.search(self.vecs[batch], beam)
                inner = self.vecs[batch] @ self.vecs[batch].T
                np.fill_diagonal(inner, -2)
                ids = np.hstack([ids, np.where(np.eye(len(batch), dtype=bool), -1, np.broadcast_to(batch, (len(batch), len(batch))))])
                val = np.hstack([val, inner])
                self._link(nbr, batch, ids, val, width)
                done += len(batch)
        finally:
            self.layers.pop()
        return nbr

    def _choose(self, ids: np.ndarray, val: np.ndarray, width: int) -> np.ndarray:
        """For each row the nearest candidates that are nearer to the node than to one already chosen; others fill up.

        ``ids`` and ``val`` are [node, candidate] with -1 for none; the result is [node, width].
        """
        val = np.where(ids < 0, -3, val)
        order = np.argsort(-val, axis=1, kind="stable")[:, : 3 * width]
        ids, val = np.take_along_axis(ids, order, 1), np.take_along_axis(val, order, 1)
        n, k = ids.shape
        own = self.vecs[ids]
        among = own @ own.transpose(0, 2, 1)
        nearest = np.full((n, k), -3, np.float32)
        taken = np.zeros((n, k), bool)
        count = np.zeros(n, int)
        for i in range(k):
            ok = (ids[:, i] >= 0) & (count < width) & (nearest[:, i] < val[:, i])
            taken[:, i] = ok
            count += ok
            nearest = np.where(ok[:, None], np.maximum(nearest, among[:, i, :]), nearest)
        rank = np.where(ids < 0, 2 * k, np.where(taken, 0, k)) + np.arange(k)
        first = np.argsort(rank, axis=1)[:, :width]
        out = np.take_along_axis(ids, first, 1)
        return out if out.shape[1] == width else np.hstack([out, np.full((n, width - out.shape[1]), -1, out.dtype)])

    def _link(self, nbr: np.ndarray, batch: np.ndarray, ids: np.ndarray, val: np.ndarray, width: int) -> None:
        half = max(2, width // 2)
        for i in range(0, len(batch), 64):
            nbr[batch[i : i + 64], :half] = self._choose(ids[i : i + 64], val[i : i + 64], half)
        out = nbr[batch, :half]
        src, dst = np.repeat(batch, half)[out.ravel() >= 0], out.ravel()[out.ravel() >= 0]
        back = (nbr[dst] == src[:, None]).any(1)  # linked already
        src, dst = src[~back], dst[~back]
        order = np.argsort(dst, kind="stable")
        src, dst = src[order], dst[order]
        nodes, at, num = np.unique(dst, return_index=True, return_counts=True)
        for lo in range(0, len(nodes), 256):
            some, a, c = nodes[lo : lo + 256], at[lo : lo + 256], num[lo : lo + 256]
            extra = np.full((len(some), c.max()), -1, np.int32)
            slot = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c)
            extra[np.repeat(np.arange(len(some)), c), slot] = src[a[0] : a[-1] + c[-1]]
            both = np.hstack([nbr[some], extra])
            free = (both >= 0).sum(1) <= width
            tight = np.flatnonzero(~free)
            packed = np.take_along_axis(both, np.argsort(both < 0, axis=1, kind="stable"), 1)[:, :width]
            nbr[some] = packed
            if len(tight):
                cand = both[tight]
                nbr[some[tight]] = self._choose(cand, np.einsum("nd,nkd->nk", self.vecs[some[tight]], self.vecs[cand]), width)

    def search(self, queries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """The best ``beam`` entries found for each query: ids (-1 where fewer) and similarities, unordered."""
        at = np.full(len(queries), self.entry)
        for nbr in self.layers[:-1]:
            while True:  # greedy descent
                cand = nbr[at]
                sims = np.einsum("qd,qkd->qk", queries, self.vecs[cand])
                sims[cand < 0] = -2
                best = sims.argmax(1)
                better = np.take_along_axis(sims, best[:, None], 1)[:, 0] > np.einsum("qd,qd->q", queries, self.vecs[at]) + 1e-7
                if not better.any():
                    break
                at = np.where(better, cand[np.arange(len(at)), best], at)
        nbr = self.layers[-1]
        q, rows = len(queries), np.arange(len(queries))
        ids = np.full((q, beam), -1, np.int64)
        val = np.full((q, beam), -2.0, np.float32)
        open_ = np.zeros((q, beam), bool)
        seen = np.zeros((q, len(self.vecs)), bool)
        ids[:, 0], val[:, 0], open_[:, 0] = at, np.einsum("qd,qd->q", queries, self.vecs[at]), True
        seen[rows, at] = True
        live = rows
        while len(live):
            gain = np.where(open_[live], val[live], -3)
            pick = gain.argmax(1)
            going = gain[np.arange(len(live)), pick] > -2.5
            live, pick = live[going], pick[going]
            if not len(live):
                break
            open_[live, pick] = False
            cand = nbr[ids[live, pick]]
            fresh = (cand >= 0) & ~seen[live[:, None], cand]
            seen[live[:, None], np.where(fresh, cand, ids[live, pick][:, None])] = True
            sims = np.einsum("qd,qkd->qk", queries[live], self.vecs[cand])
            sims[~fresh] = -2
            all_val = np.hstack([val[live], sims])
            all_ids = np.hstack([ids[live], np.where(fresh, cand, -1)])
            all_open = np.hstack([open_[live], fresh])
            top = np.argpartition(-all_val, beam - 1, axis=1)[:, :beam]
            val[live], ids[live], open_[live] = (np.take_along_axis(x, top, 1) for x in (all_val, all_ids, all_open))
        return ids, val


def range_search(graph: Graph, queries: np.ndarray, least: float, beam: int, counters: dict | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(query, entry) of similarity >= ``least`` each, beams widening until each has met its end; very wide ones scan."""
    n = len(graph.vecs)
    todo, rows, cols = np.arange(len(queries)), [], []
    while len(todo):
        if beam >= max(64, SCAN_SHARE * n):
            for i in range(0, len(todo), 512):
                r, c = np.nonzero(queries[todo[i : i + 512]] @ graph.vecs.T >= least)
                rows.append(todo[i : i + 512][r])
                cols.append(c)
            if counters is not None:
                counters["scanned"] = counters.get("scanned", 0) + len(todo)
            break
        wide = []
        for i in range(0, len(todo), 256):
            part = todo[i : i + 256]
            ids, val = graph.search(queries[part], beam)
            full = val.min(1) >= least
            r, c = np.nonzero((val >= least) & ~full[:, None])
            rows.append(part[r])
            cols.append(ids[r, c])
            wide.append(part[full])
        todo, beam = np.concatenate(wide), beam * 4
    return (np.concatenate(rows), np.concatenate(cols)) if rows else (np.zeros(0, int), np.zeros(0, int))


def audited_beam(graph: Graph, least: float, beam: int = BEAM, recall: float = RECALL, audits: int = AUDITS) -> tuple[int, float, float]:
    """The first beam (doubling) from which audited members of the shard find ``recall`` of all their true neighbours, the
    recall there, and the share of them that ended in a scan."""
    n = len(graph.vecs)
    probe = np.unique(np.linspace(0, n - 1, min(audits, n)).astype(int))
    exact = graph.vecs[probe] @ graph.vecs.T >= least
    while True:
        counters: dict = {}
        rows, cols = range_search(graph, graph.vecs[probe], least, beam, counters)
        kept = float(exact[rows, cols].sum() / max(1, exact.sum()))
        if kept >= recall or beam >= n:
            return beam, kept, counters.get("scanned", 0) / max(1, len(probe))
        beam *= 2


def unit(flat: np.ndarray) -> np.ndarray:
    return flat / np.linalg.norm(flat, axis=1, keepdims=True)


def _pack(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


_SHARD = "label string, dim int, shard int, shards int, ids array<long>, copies array<long>, vecs binary, beam int, recall double, scanned double, graph binary"


def _index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a shard: its vectors, its graph and the beam that passed the audit."""
    import pickle

    for batch in batches:
        for r in batch.to_pylist():
            order = sorted(range(len(r["members"])), key=lambda i: r["members"][i]["rep"])
            vecs = np.array([r["members"][i]["vec"] for i in order], np.float64)
            graph = Graph(unit(vecs))
            beam, kept, scanned = audited_beam(graph, COSINE - SLACK if r["least"] is None else r["least"] - SLACK)
            row = [r["label"], r["dim"], r["shard"], r["shards"], [r["members"][i]["rep"] for i in order], [r["members"][i]["copies"] for i in order], vecs.tobytes(), beam, kept, scanned, pickle.dumps((graph.entry, graph.layers))]
            kinds = [pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary(), pa.int32(), pa.float64(), pa.float64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], names=[x.split()[0] for x in _SHARD.split(", ")])


def _restore(vecs: np.ndarray, blob: bytes) -> Graph:
    import pickle

    graph = Graph.__new__(Graph)
    graph.vecs = unit(vecs).astype(np.float32)
    graph.entry, graph.layers = pickle.loads(blob)
    return graph


def tied(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of the links (a, b), sorted, and the smallest node that each reaches."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    low = np.arange(len(nodes))
    while True:
        old = low.copy()
        np.minimum.at(low, x, low[y])
        np.minimum.at(low, y, low[x])
        low = low[low]
        if (low == old).all():
            return nodes, nodes[low]


def _found(graph: Graph, own: np.ndarray, other: np.ndarray, q_ids: np.ndarray, ids: np.ndarray, copies: np.ndarray, least: float, beam: int) -> pa.RecordBatch:
    """(rep, links, top) of one block of queries against one shard; pairs are verified in double precision."""
    rows, cols = range_search(graph, unit(own).astype(np.float32), least - SLACK, beam)
    good = np.zeros(len(rows), bool)
    for i in range(0, len(rows), 65_536):
        a, b = own[rows[i : i + 65_536]], other[cols[i : i + 65_536]]
        dot = np.einsum("ij,ij->i", a, b)
        good[i : i + 65_536] = dot / (np.linalg.norm(a, axis=1) * np.linalg.norm(b, axis=1)) >= least
    good &= q_ids[rows] != ids[cols]
    rows, cols = rows[good], cols[good]
    links = np.bincount(rows, weights=copies[cols], minlength=len(q_ids)).astype(np.int64)
    nodes, tops = tied(q_ids[rows], ids[cols])
    top_of = dict(zip(nodes.tolist(), tops.tolist()))
    out = [(x, int(n), top_of[x]) for x, n in zip(q_ids.tolist(), links) if n]
    seen = {x for x, _, _ in out}
    out += [(x, 0, t) for x, t in top_of.items() if x not in seen and x != t]
    return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in (zip(*out) if out else ((), (), ()))], names=["rep", "links", "top"])


def _query(least: float):
    """Rows come by shard, its graph first: it is loaded once, and the blocks of queries stream past it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, loaded = None, None
        for batch in batches:
            for i in range(batch.num_rows):
                (r,) = batch.slice(i, 1).to_pylist()
                key, vecs = (r["label"], r["dim"], r["b"]), np.frombuffer(r["vecs"]).reshape(-1, r["dim"])
                if r["graph"] is not None:
                    shard, loaded = key, (_restore(vecs, r["graph"]), vecs, np.array(r["ids"]), np.array(r["copies"]), r["beam"])
                    continue
                if key != shard:
                    raise RuntimeError("queries came without their shard")
                graph, other, ids, copies, beam = loaded
                got = _found(graph, vecs, other, np.array(r["ids"]), ids, copies, least, beam)
                if got.num_rows:
                    yield got

    return run


def usable(col: str = "embedding"):
    """Whether a vector can link at all."""
    x = F.col(col)
    fine = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf")))
    return F.coalesce((F.size(x) > 0) & fine & F.exists(x, lambda v: v != 0), F.lit(False))


def embedding_links(vectors: DataFrame, least: float = COSINE, shard: int = SHARD) -> DataFrame:
    """vec_id, n_links, component_id and kept of every vector of ``vectors`` (vec_id, embedding, label)."""
    base = cut(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vec"), F.col("label").cast("string").alias("label")).withColumn("ok", usable("vec") & F.col("label").isNotNull() & F.col("vec_id").isNotNull()))
    # Equal vectors get one key: their label and a 128-bit hash of their components.
    key = (F.xxhash64("label", "vec").alias("k1"), F.md5(F.concat_ws(",", F.col("label"), F.col("vec").cast("array<string>"))).alias("k2"))
    good = base.filter("ok").select("vec_id", "label", "vec", *key)
    reps = cut(good.groupBy("k1", "k2").agg(F.min("vec_id").alias("rep"), F.count_distinct("vec_id").alias("copies")))
    full = good.withColumnRenamed("vec_id", "rep").join(reps, ["k1", "k2", "rep"]).groupBy("rep").agg(F.min(F.struct("label", F.size("vec").alias("dim"), "vec", "copies")).alias("x"))
    full = cut(full.select("rep", "x.*"))
    counts = full.groupBy("label", "dim").agg(F.count("*").alias("n")).select("label", "dim", F.ceil(F.col("n") / shard).cast("int").alias("shards"))
    dealt = full.join(counts, ["label", "dim"]).withColumn("shard", F.pmod(F.xxhash64("rep"), F.col("shards")).cast("int"))
    groups = dealt.groupBy("label", "dim", "shard", "shards").agg(F.collect_list(F.struct("rep", "copies", "vec")).alias("members")).withColumn("least", F.lit(float(least)))
    shards = cut(groups.mapInArrow(_index, _SHARD))
    # Every shard asks every shard of its label: its vectors go to each of them, while a graph goes to one task only.
    nothing = {"copies": "array<long>", "beam": "int", "graph": "binary"}
    asks = shards.select("label", "dim", F.explode(F.sequence(F.lit(0), F.col("shards") - 1)).alias("b"), F.lit(1).alias("kind"), "ids", "vecs", *[F.lit(None).cast(t).alias(c) for c, t in nothing.items()])
    asked = shards.select("label", "dim", F.col("shard").alias("b"), F.lit(0).alias("kind"), "ids", "vecs", *nothing)
    met = asks.unionByName(asked).repartition("label", "dim", "b").sortWithinPartitions("label", "dim", "b", "kind")
    found = cut(met.mapInArrow(_query(least), "rep long, links long, top long"))
    comp = connected_components(found.filter("rep <> top").select("rep", "top").distinct())
    totals = found.groupBy("rep").agg(F.sum("links").alias("links"))
    state = cut(reps.join(totals, "rep", "left").join(comp, F.col("rep") == F.col("node"), "left").select("k1", "k2", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("up", "rep").alias("component_id")))
    keyed = base.select("vec_id", F.when(F.col("ok"), key[0]).alias("k1"), F.when(F.col("ok"), key[1]).otherwise(F.concat(F.lit("-"), F.coalesce(F.col("vec_id").cast("string"), F.lit("")))).alias("k2"))
    out = keyed.join(state, ["k1", "k2"], "left")
    own = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), own.alias("component_id"), F.coalesce(F.col("vec_id") == own, F.lit(True)).alias("kept"))


def shard_report(vectors: DataFrame, least: float = COSINE, shard: int = SHARD) -> DataFrame:
    """Beam, audited recall, and the share of audited queries that ended in a scan, of each shard's graph."""
    full = vectors.select(F.col("vec_id").alias("rep"), F.lit(1).alias("copies"), F.col("label").cast("string").alias("label"), F.size("embedding").alias("dim"), F.col("embedding").cast("array<double>").alias("vec")).filter(usable("vec") & F.col("label").isNotNull())
    counts = full.groupBy("label", "dim").agg(F.count("*").alias("n")).select("label", "dim", F.ceil(F.col("n") / shard).cast("int").alias("shards"))
    dealt = full.join(counts, ["label", "dim"]).withColumn("shard", F.pmod(F.xxhash64("rep"), F.col("shards")).cast("int"))
    groups = dealt.groupBy("label", "dim", "shard", "shards").agg(F.collect_list(F.struct("rep", "copies", "vec")).alias("members")).withColumn("least", F.lit(float(least)))
    return groups.mapInArrow(_index, _SHARD).select("label", "shard", F.size("ids").alias("n"), "beam", "recall", "scanned")
