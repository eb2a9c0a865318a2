"""Embedding near-dedup with one navigable small-world graph per shard.

Equal vectors are one vertex. Vertices are dealt into shards by hash; each shard
gets a hierarchy of proximity graphs, and every vertex searches every shard. All
searches of a block run in step, so numpy does the work of hundreds at once. A beam
that is full of links is doubled, and so is that of a whole pair of shards until an audit
of some of its searches against brute force passes. Links are decided by the cosine in
double precision. What leaves a search is a count of links for each vertex and links
that connect what all links connect, so the output grows with the vertices.
"""

from __future__ import annotations

import io

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, discard, groups_for, join_skewed, materialize, ship

#: Vertices in a shard and bytes of their vectors, beyond the least number of shards.
SHARD_ROWS, SHARD_BYTES, LEAST_SHARDS = 100_000, 64 << 20, 6
DEGREE, BUILD_BEAM, BEAM = 16, 48, 48
#: Searches of a block that are audited, and the share of their links to be found.
AUDITED, RECALL = 64, 0.995
BLOCK = 256


class Graph:
    """Layers of proximity graphs over unit vectors; vertices come in batches."""

    def __init__(self, vectors: np.ndarray, degree: int = DEGREE, beam: int = BUILD_BEAM, build: bool = True):
        self.v = np.ascontiguousarray(vectors, np.float32)
        self.degree, self.beam = degree, beam
        n = len(self.v)
        # vertices are in the order of a hash, so every degree-th is a fair sample
        self.tops = [0]
        while degree ** len(self.tops) < n and len(self.tops) < 6:
            self.tops.append(degree ** len(self.tops))
        self.links = [np.full((-(-n // step), degree * (2 if k == 0 else 1)), -1, np.int32) for k, step in enumerate(self._steps())]
        self.count = 0
        if build:
            at, size = 0, 64
            while at < n:
                size = min(max(64, at), 512)
                self._insert(at, min(at + size, n))
                at += size

    def _steps(self) -> list[int]:
        return [max(1, s) for s in self.tops]

    # layer k holds the vertices whose number divides by its step, as number // step

    def _insert(self, a: int, b: int) -> None:
        for k, step in reversed(list(enumerate(self._steps()))):
            new = np.arange(-(-a // step), -(-b // step))
            if len(new):
                self._insert_layer(k, step, new, -(-a // step))
        self.count = b

    def _insert_layer(self, k: int, step: int, new: np.ndarray, before: int) -> None:
        v = self.v[::step]
        q = v[new]
        own = q @ q.T
        np.fill_diagonal(own, -2)
        near = min(len(new) - 1, self.degree)
        ids, sims = [], []
        if near > 0:
            top = np.argpartition(-own, near - 1, axis=1)[:, :near]
            ids.append(new[top])
            sims.append(np.take_along_axis(own, top, 1))
        if before:
            i, s = self._beam(k, step, q, self._entries(k, q), self.beam, before)
            ids.append(i)
            sims.append(s)
        if not ids:
            return
        ids, sims = np.concatenate(ids, 1), np.concatenate(sims, 1)
        chosen = self._diverse(v, ids, sims, self.degree)
        links = self.links[k]
        links[new, : chosen.shape[1]] = chosen
        src = np.repeat(new, chosen.shape[1])
        dst = chosen.ravel()
        ok = dst >= 0
        self._back(v, links, dst[ok], src[ok])

    def _diverse(self, v, ids, sims, degree) -> np.ndarray:
        """The nearest that are nearer to the vertex than to those chosen before them,
        then the nearest of the rest; -1 where there are too few."""
        order = np.argsort(-sims, axis=1, kind="stable")
        ids, sims = np.take_along_axis(ids, order, 1), np.take_along_axis(sims, order, 1)
        valid = (ids >= 0) & np.isfinite(sims) & (sims > -2)
        c = v[np.maximum(ids, 0)]
        between = np.einsum("bid,bjd->bij", c, c, optimize=True)
        m = ids.shape[1]
        keep = np.zeros(ids.shape, bool)
        closest = np.full(ids.shape, -2, np.float32)  # to a chosen one
        for j in range(m):
            keep[:, j] = valid[:, j] & (closest[:, j] < sims[:, j]) & (keep.sum(1) < degree)
            closest = np.where(keep[:, j, None], np.maximum(closest, between[:, j]), closest)
        rank = np.where(keep, 0, np.where(valid, 1, 2)) * m + np.arange(m)
        pick = np.argsort(rank, axis=1)[:, :degree]
        out = np.take_along_axis(ids, pick, 1)
        return np.where(np.take_along_axis(valid, pick, 1), out, -1).astype(np.int32)

    def _back(self, v, links, at, to) -> None:
        """Add links at -> to; where there is no room the lists are chosen anew."""
        order = np.argsort(at, kind="stable")
        at, to = at[order], to[order]
        nodes, start, n = np.unique(at, return_index=True, return_counts=True)
        width = links.shape[1]
        wide = np.full((len(nodes), width + int(n.max())), -1, np.int32)
        wide[:, :width] = links[nodes]
        col = np.arange(len(at)) - np.repeat(start, n) + width
        wide[np.repeat(np.arange(len(nodes)), n), col] = to
        used = (wide >= 0).sum(1)
        full = used > width
        packed = np.take_along_axis(wide, np.argsort(wide < 0, axis=1, kind="stable"), 1)
        links[nodes[~full]] = packed[~full, :width]
        for i in range(0, int(full.sum()), 256):
            part = np.flatnonzero(full)[i : i + 256]
            ids = packed[part]
            sims = np.einsum("bd,bjd->bj", v[nodes[part]], v[np.maximum(ids, 0)])
            sims = np.where(ids >= 0, sims, -2)
            new = np.full((len(part), width), -1, np.int32)
            got = self._diverse(v, ids, sims, width)
            new[:, : got.shape[1]] = got
            links[nodes[part]] = new

    def _entries(self, k: int, q: np.ndarray) -> np.ndarray:
        """Where searches of layer k begin: what greedy search found in the layers above."""
        steps = self._steps()
        entry = np.zeros((len(q), 1), np.int64)
        for j in range(len(steps) - 1, k, -1):
            have = -(-self.count // steps[j])
            if have:
                i, _ = self._beam(j, steps[j], q, entry // steps[j], 4, have)
                entry = np.where(i >= 0, i, 0).astype(np.int64) * steps[j]
        return entry // steps[k]

    def _beam(self, k, step, q, entry, ef, have, wide: int = 3):
        """Best `ef` of layer k for each query: numbers and similarities, -1 and -inf
        where there are fewer. The best unexpanded of each beam are expanded in step."""
        v, links = self.v[::step], self.links[k]
        rows = np.arange(len(q))
        ef = min(ef, have)
        seen = np.zeros((len(q), have), bool)
        ids = np.full((len(q), ef), -1, np.int64)
        sims = np.full((len(q), ef), -np.inf, np.float32)
        done = np.ones((len(q), ef), bool)

        def add(r, c):
            nonlocal ids, sims, done
            s = np.einsum("id,id->i", q[r], v[c])
            n = np.bincount(r, minlength=len(q))
            col = np.arange(len(r)) - np.repeat(np.cumsum(n) - n, n)
            w = int(n.max())
            more = np.full((len(q), w), -1, np.int64)
            near = np.full((len(q), w), -np.inf, np.float32)
            more[r, col], near[r, col] = c, s
            ids, sims = np.concatenate([ids, more], 1), np.concatenate([sims, near], 1)
            done = np.concatenate([done, more < 0], 1)
            top = np.argpartition(-sims, ef - 1, axis=1)[:, :ef]
            ids, sims, done = (np.take_along_axis(x, top, 1) for x in (ids, sims, done))

        flat = np.unique((rows[:, None] * have + np.minimum(entry, have - 1)).ravel())
        seen.ravel()[flat] = True
        add(flat // have, flat % have)
        while True:
            open_ = np.where(done, -np.inf, sims)
            m = min(wide, ef)
            best = np.argpartition(-open_, m - 1, axis=1)[:, :m]
            ok = np.take_along_axis(open_, best, 1) > -np.inf
            if not ok.any():
                break
            r, c = np.nonzero(ok)
            col = best[r, c]
            done[r, col] = True
            nb = links[ids[r, col]]
            flat = (r[:, None] * have + nb)[(nb >= 0) & (nb < have)]
            flat = flat[~seen.ravel()[flat]]
            if len(flat):
                flat = np.unique(flat)
                seen.ravel()[flat] = True
                add(flat // have, flat % have)
        return ids, sims

    def search(self, q: np.ndarray, ef: int):
        return self._beam(0, 1, q, self._entries(0, q), ef, len(self.v))

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, v=self.v, **{f"l{k}": x for k, x in enumerate(self.links)})
        return out.getvalue()

    @classmethod
    def load(cls, data: bytes) -> "Graph":
        with np.load(io.BytesIO(data)) as z:
            g = cls(z["v"], build=False)
            g.links = [z[f"l{k}"] for k in range(len(g.links))]
        g.count = len(g.v)
        return g


def unit(vectors: np.ndarray) -> np.ndarray:
    return vectors / np.sqrt((vectors * vectors).sum(axis=1, keepdims=True))


class Forest:
    """What is connected by links, kept by a root for each vertex."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, x: np.ndarray) -> np.ndarray:
        while True:
            y = self.up[x]
            if (y == x).all():
                return x
            self.up[x] = self.up[y]
            x = y

    def join(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Join both ends of every link; which links made a difference."""
        used = np.zeros(len(a), bool)
        todo = np.arange(len(a))
        while len(todo):
            p, q = self.root(a[todo]), self.root(b[todo])
            apart = p != q
            todo, p, q = todo[apart], p[apart], q[apart]
            if not len(todo):
                break
            high, low = np.maximum(p, q), np.minimum(p, q)
            high, first = np.unique(high, return_index=True)  # one link a root and turn
            self.up[high] = low[first]
            used[todo[first]] = True
        return used


def links_between(graph: Graph, targets: np.ndarray, queries: np.ndarray, threshold: float, same: bool = False, beam: int = BEAM, audited: int = AUDITED, recall: float = RECALL):
    """Blocks of index pairs (query, target) with a cosine of at least `threshold`; both
    arrays are doubles as given. A block has the links of at most BLOCK queries, so what
    is held at once is bounded by the links of these. With `same`, queries and targets
    are one table, and each of its links comes once. The beam grows until the audit
    passes: of searches that have links by brute force, as many as the audit draws, the
    share of the links that they find, averaged over the searches so that no dense group
    speaks for the others."""
    tu, qu = unit(targets), unit(queries)
    q32 = qu.astype(np.float32)
    slack = np.float32(threshold - 1e-4)

    def search(which: np.ndarray, ef: int):
        """(rows, ids, links) blocks; beams that are full of links are doubled."""
        while len(which):
            wider = []
            for i in range(0, len(which), BLOCK):
                part = which[i : i + BLOCK]
                ids, sims = graph.search(q32[part], ef)
                full = (sims >= slack).all(1) & (ids >= 0).all(1) & (ef < len(targets))
                r, c = np.nonzero((sims >= slack) & (ids >= 0) & ~full[:, None])
                a, b = part[r].astype(np.int64), ids[r, c].astype(np.int64)
                ok = np.concatenate([np.einsum("id,id->i", qu[a[k : k + 50_000]], tu[b[k : k + 50_000]]) for k in range(0, len(a), 50_000)] or [np.empty(0)]) >= threshold
                yield a[ok], b[ok]
                wider.append(part[full])
            which, ef = np.concatenate(wider), 2 * ef

    probe, truth = audit(tu, qu, threshold, same, audited)
    while len(probe):
        hit = np.zeros(len(queries), np.int64)
        for a, b in search(probe, beam):
            if same:
                a = a[a != b]
            hit += np.bincount(a, minlength=len(queries))
        if np.mean(hit[probe] / truth) >= recall or beam >= len(targets):
            break
        beam *= 2
    for a, b in search(np.arange(len(queries)), beam):
        if same:  # the search of the lesser end decides
            a, b = a[a < b], b[a < b]
        yield a, b


def audit(tu: np.ndarray, qu: np.ndarray, threshold: float, same: bool, audited: int) -> tuple[np.ndarray, np.ndarray]:
    """Up to `audited` queries that have links, spread over all, and how many links each
    has by brute force. Draws go on, up to 16 times as many, where links are rare."""
    order = np.argsort((np.arange(len(qu), dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)))[: 16 * audited]
    found, counts = [], []
    for i in range(0, len(order), audited):
        part = order[i : i + audited]
        n = np.zeros(len(part), np.int64)
        for k in range(0, len(tu), 20_000):
            n += ((qu[part] @ tu[k : k + 20_000].T) >= threshold).sum(axis=1)
        n -= same
        found.append(part[n > 0])
        counts.append(n[n > 0])
        if sum(map(len, found)) >= audited:
            break
    return np.concatenate(found)[:audited], np.concatenate(counts)[:audited]


def _build(pdf):
    import pandas as pd

    pdf = pdf.sort_values(["deal", "rep"])
    v = np.array(pdf["vector"].tolist(), np.float64)
    g = Graph(unit(v))
    return pd.DataFrame({"shard": [int(pdf["shard"].iloc[0])], "dims": [v.shape[1]], "reps": [pdf["rep"].to_numpy(np.int64).tobytes()], "sizes": [pdf["n"].to_numpy(np.int64).tobytes()], "vectors": [v.tobytes()], "graph": [g.dump()]})


def _search(threshold: float):
    """For two shards, or a shard and itself: how many rows each vertex links with on the
    other side, and links that connect what all links connect, one fewer than the
    vertices of a part. No list of all links is made."""

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                sides = []
                for p in ("q_", ""):
                    reps = np.frombuffer(row[p + "reps"], np.int64)
                    sides.append((reps, np.frombuffer(row[p + "sizes"], np.int64), np.frombuffer(row[p + "vectors"], np.float64).reshape(len(reps), -1)))
                (mine, weights, queries), (reps, sizes, targets) = sides
                same = row["q_shard"] == row["target"]
                others, back = np.zeros(len(mine), np.int64), np.zeros(len(reps), np.int64)
                forest, offset = Forest(len(mine) + (0 if same else len(reps))), 0 if same else len(mine)
                a_out, b_out = [], []
                for a, b in links_between(Graph.load(row["graph"]), targets, queries, threshold, same):
                    np.add.at(others, a, sizes[b])
                    np.add.at(others if same else back, b, weights[a])
                    used = forest.join(a, b + offset)
                    a_out.append(mine[a[used]])
                    b_out.append(reps[b[used]])
                linked = np.concatenate([mine[others > 0], reps[back > 0]])
                count = np.concatenate([others[others > 0], back[back > 0]])
                x, y = (np.concatenate(z) if z else np.empty(0, np.int64) for z in (a_out, b_out))
                none = pa.nulls
                yield pa.RecordBatch.from_arrays([pa.array(linked), none(len(linked), pa.int64()), pa.array(count)], ["a", "b", "others"])
                yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), none(len(x), pa.int64())], ["a", "b", "others"])

    return run


def near_vectors(vectors: DataFrame, threshold: float = 0.9) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of (vec_id, embedding).

    Vectors that are null, empty, zero or hold null or non-finite components link
    with nothing. Only vectors of one length are compared. Rows of equal vectors link
    with each other, repeated rows too; a null id is never the smallest unless a
    component has no other; other columns are left out; an empty table gives no rows.
    """
    spark = vectors.sparkSession
    ship(spark)
    v = F.col("vector")
    rows = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vector"))
    usable = (
        v.isNotNull()
        & (F.size(v) > 0)
        & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists(v, lambda x: x != 0)
    )
    # -0.0 is 0.0; equal vectors are one vertex, named by the place of its first row
    rows = rows.withColumn("ok", F.coalesce(usable, F.lit(False))).withColumn("vector", F.when(F.col("ok"), F.transform(v, lambda x: x + F.lit(0.0))))
    rows = materialize(rows.withColumn("row", F.monotonically_increasing_id()), "vectors")
    rows = rows.withColumn("hash", F.struct(F.xxhash64("vector"), F.xxhash64(F.lit(7), "vector")))
    groups = rows.where("ok").groupBy("hash", "vector").agg(F.min("row").alias("rep"), F.min("vec_id").alias("low"), F.count("*").alias("n"))
    groups = materialize(groups, "vertices")
    same_hash = groups.groupBy("hash").count().where("count > 1").limit(1).count()
    if same_hash:
        raise ValueError("different vectors share a 128-bit hash; hash them with another seed")
    total = rows.count()
    count, held = groups.agg(F.count("*"), F.coalesce(F.sum(8 * F.size("vector").cast("bigint")), F.lit(0))).first()
    shards = max(LEAST_SHARDS, groups_for(count, SHARD_ROWS), groups_for(held, SHARD_BYTES))
    deal = F.xxhash64("hash", F.lit(7))
    dealt = groups.select(F.pmod(deal, F.lit(shards)).cast("int").alias("shard"), F.size("vector").alias("dims"), deal.alias("deal"), "rep", "n", "vector")
    built = dealt.groupBy("shard", "dims").applyInPandas(_build, "shard int, dims int, reps binary, sizes binary, vectors binary, graph binary")
    built = materialize(built, "graphs")
    # every two shards meet once, in a task of their own: they are few and large
    asks = built.select(F.col("shard").alias("q_shard"), "dims", *[F.col(c).alias(f"q_{c}") for c in ("reps", "sizes", "vectors")])
    asks = asks.withColumn("target", F.explode(F.sequence("q_shard", F.lit(shards - 1))))
    pairs = asks.join(built.withColumnRenamed("shard", "target"), ["target", "dims"]).withColumn("turn", F.col("q_shard") * shards + F.col("target"))
    found = pairs.repartitionByRange(shards * (shards + 1) // 2, "turn").mapInArrow(_search(threshold), "a bigint, b bigint, others bigint")
    searched = materialize(found, "vector-links")
    degree = searched.where("others is not null").groupBy("a").agg(F.sum("others").alias("others"))
    links = searched.where("others is null").select("a", "b")
    found = components(links)
    known = (
        groups.join(degree, groups.rep == degree.a, "left")
        .join(found, groups.rep == found.node, "left")
        .select("hash", "low", "n", (F.coalesce("others", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("part"))
    )
    known = materialize(known, "known-vertices")
    named = materialize(known.join(known.groupBy("part").agg(F.min("low").alias("component_id")), "part").select("hash", "n", "n_links", "component_id"), "named-vertices")
    for done in (groups, built, searched, known):
        discard(done)
    linked = join_skewed(rows.where("ok").select("vec_id", "hash"), named, "hash", "n", total).select("vec_id", "n_links", "component_id")
    alone = rows.where("not ok").select("vec_id", F.lit(0).cast("bigint").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
