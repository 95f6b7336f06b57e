"""Links of near vectors by navigable small-world graphs per shard (operator 3).

Equal vectors stand for one another. The different ones are dealt by hash into shards; each shard builds a hierarchy of
small-world graphs (neighbours chosen for diversity, so that tight clusters stay reachable). Every vector, in slices,
is a query to every shard. A query's beam is widened while its last place is still near the bound, and a slice's beams
are widened until an audit against all vectors of the shard finds every link of its sample; a slice whose beams of the
whole shard still fail is answered by exact products, block by block. Links are checked by cosine in double precision,
vectors being scaled by their largest component first, so that no size of numbers overflows; each slice hands on counts and a spanning forest of its links, never the links of a group,
and the forests are joined into components.

Vectors that are null, zero, or hold null or non-finite components link with nothing (0 links, own component), likewise
vectors of another length than the most common one. A shard's index is sent once for SLICE queries, about as many bytes as they are. Rows of one vec_id are answered each. Extra columns are left out.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, cut, table

LEAST = 0.9
#: Shards, at least; rows of one, at most; queries of a slice.
SHARDS = 12
SHARD_ROWS = 50_000
SLICE = 32_768
DEGREE = 12
MOST_DEGREE = 24
BEAM_BUILD = 32
BEAM = 32
#: A beam is wide enough when its last place lies this far below the bound.
MARGIN = 0.03
AUDIT = 64
BATCH = 256
_AT_ONCE = 4


def _top(sims: np.ndarray, k: int) -> np.ndarray:
    if sims.shape[1] <= k:
        return np.argsort(-sims, axis=1)
    at = np.argpartition(-sims, k - 1, axis=1)[:, :k]
    return np.take_along_axis(at, np.argsort(-np.take_along_axis(sims, at, axis=1), axis=1), axis=1)


def diverse(cand: np.ndarray, sims: np.ndarray, v: np.ndarray, most: int) -> np.ndarray:
    """[q, most] of candidates (best first, -1 empty): each nearer to the query than to any chosen before; then the nearest others."""
    q, c = cand.shape
    x = v[np.maximum(cand, 0)]
    between = np.matmul(x, x.transpose(0, 2, 1))
    chosen = np.zeros((q, c), dtype=bool)
    closest = np.full((q, c), -2.0, dtype=np.float32)
    for k in range(c):
        take = (cand[:, k] >= 0) & (sims[:, k] > closest[:, k]) & (chosen.sum(axis=1) < most)
        chosen[:, k] = take
        closest = np.where(take[:, None], np.maximum(closest, between[:, k]), closest)
    rank = np.where(chosen, 0, c) + np.arange(c)
    rank[cand < 0] = 3 * c
    order = np.argsort(rank, axis=1, kind="stable")[:, :most]
    return np.take_along_axis(cand, order, axis=1)


def search(adj: np.ndarray, v: np.ndarray, asked: np.ndarray, entry: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """[q, beam] nodes (-1 empty) and similarities, best first: beams of many queries move on together."""
    q, n = len(asked), len(v)
    beam = min(beam, n)
    out_ids = np.full((q, beam), -1, dtype=np.int64)
    out_sims = np.full((q, beam), -3.0, dtype=np.float32)
    seen = np.zeros((q, n), dtype=bool)
    ids = np.full((q, beam), -1, dtype=np.int64)
    sims = np.full((q, beam), -3.0, dtype=np.float32)
    e = np.sort(entry, axis=1)
    fresh = e >= 0
    fresh[:, 1:] &= e[:, 1:] != e[:, :-1]
    s = np.where(fresh, np.einsum("qd,qkd->qk", asked, v[np.maximum(e, 0)]), -3.0).astype(np.float32)
    r, c = np.nonzero(fresh)
    seen[r, e[r, c]] = True
    at = _top(s, beam)
    w = at.shape[1]
    ids[:, :w] = np.where(np.take_along_axis(fresh, at, axis=1), np.take_along_axis(e, at, axis=1), -1)
    sims[:, :w] = np.take_along_axis(s, at, axis=1)
    spent = ids < 0
    live = np.arange(q)
    while len(live):
        open_ = np.where(spent, -3.0, sims)
        k = min(_AT_ONCE, beam)
        pick = _top(open_, k)
        valid = np.take_along_axis(open_, pick, axis=1) > -2.5
        going = valid.any(axis=1)
        if not going.all():
            stop = ~going
            out_ids[live[stop]], out_sims[live[stop]] = ids[stop], sims[stop]
            live, ids, sims, spent, pick, valid = live[going], ids[going], sims[going], spent[going], pick[going], valid[going]
            if not len(live):
                break
        np.put_along_axis(spent, pick, True, axis=1)
        nodes = np.where(valid, np.take_along_axis(ids, pick, axis=1), -1)
        near = np.where(nodes[:, :, None] >= 0, adj[np.maximum(nodes, 0)], -1).reshape(len(live), -1)
        near = np.sort(near, axis=1)
        new = near >= 0
        new[:, 1:] &= near[:, 1:] != near[:, :-1]
        new &= ~seen[live[:, None], np.maximum(near, 0)]
        r, c = np.nonzero(new)
        if not len(r):
            continue
        found = near[r, c]
        seen[live[r], found] = True
        got = np.full(near.shape, -3.0, dtype=np.float32)
        got[r, c] = np.einsum("kd,kd->k", asked[live[r]], v[found])
        all_sims = np.concatenate([sims, got], axis=1)
        all_ids = np.concatenate([ids, np.where(new, near, -1)], axis=1)
        all_spent = np.concatenate([spent, ~new], axis=1)
        at = _top(all_sims, beam)
        ids, sims, spent = (np.take_along_axis(x, at, axis=1) for x in (all_ids, all_sims, all_spent))
    return out_ids, out_sims


class Graph:
    """A shard's layers, coarse to fine: nodes (places in the shard), neighbours (places in the layer)."""

    def __init__(self, v: np.ndarray):
        self.v = np.ascontiguousarray(v, dtype=np.float32)
        n = len(v)
        rng = np.random.default_rng(n)
        level = np.floor(-np.log(np.maximum(rng.random(n), 1e-12)) / np.log(DEGREE)).astype(int)
        top = 0
        while (level > top).sum() > 32:
            top += 1
        self.layers: list[tuple[np.ndarray, np.ndarray]] = []
        for k in range(top, -1, -1):
            nodes = np.flatnonzero(level >= k) if k else np.arange(n)
            self.layers.append((nodes, self._grow(nodes)))

    def _entries(self, asked: np.ndarray, nodes: np.ndarray) -> np.ndarray:
        """Places in the layer of nodes that the layers above lead to."""
        if not self.layers:
            return np.tile(np.arange(min(4, len(nodes))), (len(asked), 1))
        found = self.down(asked, 4)
        at = np.searchsorted(nodes, found)
        return np.where(found >= 0, at, -1)

    def down(self, asked: np.ndarray, beam: int) -> np.ndarray:
        """Shard places of the best nodes of the finest layer so far."""
        got = None
        for k, (nodes, adj) in enumerate(self.layers):
            v = self.v[nodes]
            if got is None:
                entry = np.tile(np.arange(min(8, len(nodes))), (len(asked), 1))
            else:
                entry = np.where(got >= 0, np.searchsorted(nodes, got), -1)
            ids, _ = search(adj, v, asked, entry, beam if k == len(self.layers) - 1 else 8)
            got = np.where(ids >= 0, nodes[np.maximum(ids, 0)], -1)
        return got

    def _grow(self, nodes: np.ndarray) -> np.ndarray:
        """Insert a layer's nodes in batches: search, choose neighbours, link back; full nodes choose anew."""
        n = len(nodes)
        v = self.v[nodes]
        adj = np.full((n, MOST_DEGREE), -1, dtype=np.int64)
        if n < 2:
            return adj
        entries = self._entries(v, nodes)
        placed = 0
        while placed < n:
            to = min(n, max(placed + 1, min(placed + BATCH, 2 * placed), 64 if not placed else 0))
            here = np.arange(placed, to)
            asked = v[here]
            own = asked @ asked.T
            np.fill_diagonal(own, -3.0)
            if placed:
                entry = np.where(entries[here] < placed, entries[here], -1)
                entry = np.concatenate([entry, np.tile(np.linspace(0, placed - 1, 4).astype(np.int64), (len(here), 1))], axis=1)
                ids, sims = search(adj[:placed], v[:placed], asked, entry, BEAM_BUILD)
            else:
                ids, sims = np.full((len(here), 0), -1, dtype=np.int64), np.zeros((len(here), 0), dtype=np.float32)
            mate = _top(own, min(BEAM_BUILD, len(here)))
            mate_sims = np.take_along_axis(own, mate, axis=1)
            cand = np.concatenate([ids, np.where(mate_sims > -2.5, here[mate], -1)], axis=1)
            cs = np.concatenate([sims, mate_sims], axis=1)
            order = _top(cs, BEAM_BUILD)
            picked = diverse(np.take_along_axis(cand, order, axis=1), np.take_along_axis(cs, order, axis=1), v, DEGREE)
            adj[here, : picked.shape[1]] = picked
            # Back links.
            r, c = np.nonzero(picked >= 0)
            self._link(adj, v, picked[r, c], here[r])
            placed = to
        return adj

    @staticmethod
    def _link(adj: np.ndarray, v: np.ndarray, src: np.ndarray, dst: np.ndarray) -> None:
        order = np.lexsort((dst, src))
        src, dst = src[order], dst[order]
        nodes, first, count = np.unique(src, return_index=True, return_counts=True)
        wide = int(count.max())
        extra = np.full((len(nodes), wide), -1, dtype=np.int64)
        extra[np.repeat(np.arange(len(nodes)), count), np.arange(len(src)) - np.repeat(first, count)] = dst
        for at in range(0, len(nodes), 512):
            some = nodes[at : at + 512]
            both = np.sort(np.concatenate([adj[some], extra[at : at + 512]], axis=1), axis=1)[:, ::-1]
            both[:, 1:][both[:, 1:] == both[:, :-1]] = -1
            full = (both >= 0).sum(axis=1) > MOST_DEGREE
            easy = np.sort(both[~full], axis=1)[:, ::-1][:, :MOST_DEGREE]
            adj[some[~full], : easy.shape[1]] = easy
            if full.any():
                c = both[full]
                s = np.where(c >= 0, np.einsum("qd,qkd->qk", v[some[full]], v[np.maximum(c, 0)]), -3.0).astype(np.float32)
                o = _top(s, min(c.shape[1], 3 * MOST_DEGREE))
                adj[some[full]] = diverse(np.take_along_axis(c, o, axis=1), np.take_along_axis(s, o, axis=1), v, MOST_DEGREE)

    def within(self, asked: np.ndarray, least: float) -> list[np.ndarray]:
        """For each query the shard places of cosine least or more, as far as beams wide enough for an audit find them."""
        out: list[np.ndarray] = [np.empty(0, dtype=np.int64)] * len(asked)
        asked32 = asked.astype(np.float32)
        beam = min(BEAM, len(self.v))
        nodes, adj = self.layers[-1]
        while True:
            todo, now = np.arange(len(asked)), beam
            while len(todo):
                wider = []
                batch = max(16, min(BATCH, 4_000_000 // max(1, now * MOST_DEGREE)))
                for at in range(0, len(todo), batch):
                    rows = todo[at : at + batch]
                    entry = self._start(asked32[rows])
                    ids, sims = search(adj, self.v, asked32[rows], entry, now)
                    for r, i, s in zip(rows, ids, sims, strict=True):
                        out[r] = i[(i >= 0) & (s >= least - 1e-4)]
                    if now < len(self.v):
                        wider.append(rows[sims[:, -1] >= least - MARGIN])
                todo, now = (np.concatenate(wider) if wider else np.empty(0, dtype=int)), min(4 * now, len(self.v))
            if self._audit(asked32, out, least):
                return out
            if beam >= len(self.v):
                return self._exact(asked32, least)
            beam = min(2 * beam, len(self.v))

    def _start(self, asked: np.ndarray) -> np.ndarray:
        if len(self.layers) == 1:
            return np.tile(np.arange(min(8, len(self.v))), (len(asked), 1))
        fine = self.layers.pop()
        try:
            return self.down(asked, 8)
        finally:
            self.layers.append(fine)

    def _audit(self, asked: np.ndarray, out: list[np.ndarray], least: float) -> bool:
        """Whether a sample of the queries, half of it of queries with links, has all its links, those at the bound too."""
        rng = np.random.default_rng(len(asked))
        linked = np.array([i for i, x in enumerate(out) if len(x) > 1], dtype=int)
        sample = np.unique(np.concatenate([rng.permutation(len(asked))[:AUDIT], rng.permutation(linked)[:AUDIT]]).astype(int))
        exact = asked[sample] @ self.v.T >= least - 5e-5  # single precision: half of what the beams leave to the check
        return all(set(np.flatnonzero(e)) <= set(out[i].tolist()) for i, e in zip(sample, exact, strict=True))

    def _exact(self, asked: np.ndarray, least: float) -> list[np.ndarray]:
        return [np.flatnonzero(row) for at in range(0, len(asked), BATCH) for row in asked[at : at + BATCH] @ self.v.T >= least - 1e-4]


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Vertices of edges (a, b), each with one representative of its tree."""
    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)], flat[len(a) :]
    label = np.arange(len(ids))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new]
        if (new == label).all():
            return ids, ids[label]
        label = new


def _unit(v: np.ndarray) -> np.ndarray:
    v = v / np.abs(v).max(axis=1, keepdims=True)
    return v / np.linalg.norm(v, axis=1, keepdims=True)


def _pack(pdf: pd.DataFrame) -> pd.DataFrame:
    import pickle

    pdf = pdf.sort_values("rep")
    v = np.stack(pdf["v"].to_numpy()).astype(np.float64)
    graph = Graph(_unit(v))
    single = v.astype(np.float32)
    blob = pickle.dumps((pdf["rep"].to_numpy(), pdf["n"].to_numpy(), single if (single == v).all() else v, [(a, b.astype(np.int32)) for a, b in graph.layers]), protocol=5)
    return pd.DataFrame({"shard": [int(pdf["shard"].iloc[0])], "blob": [blob]})


def _ask(index: pd.DataFrame, asked: pd.DataFrame, least: float) -> pd.DataFrame:
    import pickle

    empty = pd.DataFrame({"a": pd.Series(dtype="int64"), "b": pd.Series(dtype="int64"), "n": pd.Series(dtype="int64")})
    if not len(index) or not len(asked):
        return empty
    rep, n, v, layers = pickle.loads(index["blob"].iloc[0])
    graph = Graph.__new__(Graph)
    v = _unit(v.astype(np.float64))
    graph.v = v.astype(np.float32)
    graph.layers = layers
    q = _unit(np.stack(asked["v"].to_numpy()).astype(np.float64))
    q_rep = asked["rep"].to_numpy()
    found = graph.within(q, least)
    at = np.repeat(np.arange(len(q)), [len(x) for x in found])
    to = np.concatenate(found).astype(int) if len(found) else np.empty(0, dtype=int)
    good = np.zeros(len(at), dtype=bool)
    for k in range(0, len(at), 100_000):
        i, j = at[k : k + 100_000], to[k : k + 100_000]
        good[k : k + 100_000] = (np.einsum("kd,kd->k", q[i], v[j]) >= least) & (q_rep[i] != rep[j])
    at, to = at[good], to[good]
    if not len(at):
        return empty
    links = np.bincount(at, weights=n[to], minlength=len(q)).astype(np.int64)
    vertex, root = _forest(q_rep[at], rep[to])
    out = pd.DataFrame({"a": vertex, "b": root, "n": 0})
    some = np.flatnonzero(links)
    return pd.concat([out[out.a != out.b], pd.DataFrame({"a": q_rep[some], "b": q_rep[some], "n": links[some]})])


def links(vectors: DataFrame, least: float = LEAST) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row of vectors (vec_id, embedding)."""
    d = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    sound = F.col("v").isNotNull() & ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf")))) & F.exists("v", lambda x: x != 0)
    d = d.withColumn("ok", F.coalesce(sound, F.lit(False)))
    lengths = d.where("ok").groupBy(F.size("v").alias("k")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "k").limit(1).collect()
    size = lengths[0].k if lengths else 0
    d = d.withColumn("ok", F.col("ok") & (F.size("v") == size))
    reps = cut(d.where("ok").groupBy("v").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("n")))
    total = reps.count()
    shards = max(SHARDS, -(-total // SHARD_ROWS))
    slices = max(1, -(-total // SLICE))
    placed = reps.withColumn("shard", F.pmod(F.xxhash64("rep"), F.lit(shards)).cast("int"))
    index = cut(placed.groupBy("shard").applyInPandas(_pack, "shard int, blob binary"))
    every = F.explode(F.sequence(F.lit(0), F.lit(shards - 1)))
    asked = reps.withColumn("slice", F.pmod(F.xxhash64("rep", F.lit(7)), F.lit(slices)).cast("int")).select("rep", "v", "slice", every.alias("shard"))
    blobs = index.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))
    got = cut(blobs.groupBy("shard", "slice").cogroup(asked.groupBy("shard", "slice")).applyInPandas(lambda i, a: _ask(i, a, least), "a long, b long, n long"))
    counts = got.where("a = b").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("others"))
    comp = components(got.where("a <> b").select("a", "b"))
    answers = cut(reps.join(counts, "rep", "left").join(comp.withColumnRenamed("id", "rep"), "rep", "left").select(F.col("v").alias("_v"), (F.coalesce("others", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id")))
    out = d.join(answers.hint("merge"), F.col("ok") & (F.col("v") == F.col("_v")), "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return links(table(spark, sf_dir, "embeddings"))
