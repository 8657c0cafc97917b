"""Near-duplicate vectors by robust-pruned graphs on overlapping cluster shards."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, saved
from .components import components

#: Vectors that the centroids are fitted on, at most (every vector is indexed).
SAMPLE = 8192
#: Vectors of a shard, without overlap; centroids, at most.
SHARD, MOST_SHARDS = 1500, 2048
#: Shards that a vector is indexed in: tried in turn until the audit's recall reaches ENOUGH.
OVERLAPS = (4, 8, 16)
ENOUGH = 0.98
#: A recall below this is an error.
DEMANDED = 0.9
#: Neighbours looked at for pruning and kept, slack of the pruning, width of the search.
NEAR, DEGREE, SLACK, WIDTH = 64, 24, 1.2, 32
#: Vectors asked for in a group of the exact search, about.
ASKED = 4096
#: Vectors that the audit compares with all others.
AUDIT = 128


def unit_rows(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(unit vectors as doubles, whether each is usable: not null, of that width, finite without null components, not zero). Lengths are taken of scaled vectors, so huge and tiny components neither overflow nor vanish."""
    rows = column.to_pylist()
    x = np.array([[np.nan if v is None else v for v in r] if r is not None and len(r) == width else [np.nan] * width for r in rows], dtype=np.float64).reshape(len(rows), width)
    large = np.abs(x).max(1, initial=0.0)
    ok = np.isfinite(large) & (large > 0)
    x = np.where(ok[:, None], x, 0.0) / np.where(ok, large, 1.0)[:, None]
    norm = np.sqrt((x * x).sum(1))
    return x / np.where(ok, norm, 1.0)[:, None], ok


def usual_width(vectors: DataFrame) -> int:
    """The most frequent number of components in the whole table, of equally frequent ones the largest; 0 without any."""
    counts = vectors.where("embedding is not null").groupBy(F.size("embedding").alias("w")).agg(F.count("*").alias("n"))
    return (counts.agg(F.max(F.struct("n", "w"))["w"]).first()[0]) or 0


def _units(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        u, ok = unit_rows(b.column("embedding"), width)
        yield pa.RecordBatch.from_arrays([b.column("vec_id"), pa.array([r.tobytes() if k else None for r, k in zip(u, ok)], pa.binary())], names=["vec_id", "unit"])


def matrix(blobs: list[bytes] | pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(blobs), dtype=np.float64).reshape(len(blobs), -1)


def centroids(x: np.ndarray, k: int, rounds: int = 8) -> np.ndarray:
    """Spherical k-means from evenly spaced rows."""
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(rounds):
        at = (x @ c.T).argmax(1)
        total = np.zeros_like(c)
        np.add.at(total, at, x)
        norm = np.linalg.norm(total, axis=1)
        c = np.where(norm[:, None] > 0, total / np.where(norm > 0, norm, 1)[:, None], c)
    return c


def robust_prune(x: np.ndarray, near: np.ndarray, sims: np.ndarray) -> list[np.ndarray]:
    """For each row, at most DEGREE of its candidates, nearest first: one is passed over if a kept one is nearer to it, by the slack, than the row is."""
    out = []
    for i in range(len(near)):
        ids, d = near[i], np.sqrt(np.maximum(0, 2 - 2 * sims[i]))
        ids, d = ids[ids >= 0], d[ids >= 0]
        among = np.sqrt(np.maximum(0, 2 - 2 * (x[ids] @ x[ids].T)))
        open_ = np.ones(len(ids), dtype=bool)
        kept = []
        for j in range(len(ids)):
            if open_[j]:
                kept.append(ids[j])
                if len(kept) == DEGREE:
                    break
                open_ &= SLACK * among[j] > d
        out.append(np.array(kept, dtype=np.int64))
    return out


def shard_graph(x: np.ndarray) -> list[np.ndarray]:
    """Adjacency of a shard: pruned nearest neighbours, and the way back to each."""
    n = len(x)
    k = min(NEAR, n - 1)
    if k < 1:
        return [np.zeros(0, dtype=np.int64) for _ in range(n)]
    near, sims = np.zeros((n, k), dtype=np.int64), np.zeros((n, k))
    for a in range(0, n, 512):
        s = x[a : a + 512] @ x.T
        s[np.arange(len(s)), np.arange(a, a + len(s))] = -2
        top = np.argpartition(-s, k - 1, axis=1)[:, :k]
        v = np.take_along_axis(s, top, 1)
        order = np.argsort(-v, axis=1, kind="stable")
        near[a : a + 512], sims[a : a + 512] = np.take_along_axis(top, order, 1), np.take_along_axis(v, order, 1)
    out = robust_prune(x, near, sims)
    back: list[list[int]] = [[] for _ in range(n)]
    for i, js in enumerate(out):
        for j in js.tolist():
            if len(back[j]) < DEGREE:
                back[j].append(i)
    return [np.unique(np.concatenate([a, np.array(b, dtype=np.int64)])) for a, b in zip(out, back)]


def range_search(x: np.ndarray, adjacency: list[np.ndarray], queries: np.ndarray, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(query row, found row) pairs with cosine >= least, a block of queries at a time.

    Greedy search of WIDTH from the shard's medoid and from the query's own place, always on from the nearest row not yet
    expanded, until the best WIDTH are; then from everything in range to its neighbours, for as long as more comes in range.
    """
    n = len(x)
    degree = max((len(a) for a in adjacency), default=0)
    if n < 2 or degree == 0:
        return
    table = np.full((n, degree), -1, dtype=np.int64)
    for i, a in enumerate(adjacency):
        table[i, : len(a)] = a
    medoid = int((x @ x.mean(0)).argmax())
    for at in range(0, len(queries), 256):
        q = queries[at : at + 256]
        m, rows = len(q), np.arange(len(q))
        seen = np.zeros((m, n + 1), dtype=bool)
        seen[:, n] = True
        found = np.zeros((m, n), dtype=bool)
        ids = np.column_stack([np.full(m, medoid), np.where(q == medoid, n, q)])
        sims = np.where(ids == n, -2.0, np.einsum("md,mkd->mk", x[q], x[np.minimum(ids, n - 1)]))
        seen[rows[:, None], ids] = True
        done = ids == n
        while True:
            pick = np.where(done, -3.0, sims).argmax(1)
            live = ~done[rows, pick]
            if not live.any():
                break
            r = rows[live]
            done[r, pick[live]] = True
            new = table[ids[r, pick[live]]]
            new = np.where(new < 0, n, new)
            new = np.where(seen[r[:, None], new], n, new)
            seen[r[:, None], new] = True
            s = np.where(new == n, -2.0, np.einsum("md,mkd->mk", x[q[r]], x[np.minimum(new, n - 1)]))
            width = ids.shape[1]
            more_i, more_s, more_d = np.full((m, degree), n), np.full((m, degree), -2.0), np.ones((m, degree), dtype=bool)
            more_i[r], more_s[r], more_d[r] = new, s, new == n
            ids, sims, done = np.hstack([ids, more_i]), np.hstack([sims, more_s]), np.hstack([done, more_d])
            hit = (sims >= least) & (ids < n)
            found[np.nonzero(hit)[0], ids[hit]] = True
            if width + degree > WIDTH:
                best = np.argsort(-sims, axis=1, kind="stable")[:, :WIDTH]
                ids, sims, done = (np.take_along_axis(v, best, 1) for v in (ids, sims, done))
        edge = np.argwhere(found)
        edge = np.vstack([edge, np.column_stack([rows, q])])
        while len(edge):
            new = table[edge[:, 1]]
            who = np.repeat(edge[:, 0], degree)[new.ravel() >= 0]
            new = new.ravel()[new.ravel() >= 0]
            fresh = ~found[who, new] & (new != q[who])
            pair = np.unique(who[fresh] * n + new[fresh])
            who, new = pair // n, pair % n
            ok = np.zeros(len(pair), dtype=bool)
            for a in range(0, len(pair), 100_000):
                ok[a : a + 100_000] = np.einsum("kd,kd->k", x[q[who[a : a + 100_000]]], x[new[a : a + 100_000]]) >= least
            edge = np.column_stack([who[ok], new[ok]])
            found[edge[:, 0], edge[:, 1]] = True
        found[rows, q] = False
        a, b = np.nonzero(found)
        exact = np.einsum("kd,kd->k", x[q[a]], x[b]) >= least
        yield q[a[exact]], b[exact]


def _build(group: pd.DataFrame) -> pd.DataFrame:
    group = group.sort_values("node")
    node = group["node"].to_numpy()
    adjacency = shard_graph(matrix(group["unit"]))
    return pd.DataFrame({"node": node, "shard": group["shard"].to_numpy(), "next": [node[a] for a in adjacency]})


def _search(group: pd.DataFrame, least: float) -> pd.DataFrame:
    """kind 0: (node, weight of what it links with in its home), 1: links of a spanning forest, 2: links over the home's border."""
    group = group.sort_values("node")
    node, weight = group["node"].to_numpy(), group["weight"].to_numpy()
    mine = (group["shard"] == group["home"]).to_numpy()
    x = matrix(group["unit"])
    adjacency = []
    for a in group["next"]:
        a = np.unique(np.asarray(a, dtype=np.int64)) if a is not None else np.zeros(0, dtype=np.int64)
        at = np.minimum(np.searchsorted(node, a), len(node) - 1)
        adjacency.append(at[node[at] == a])
    root = np.arange(len(node))
    count = np.zeros(len(node), dtype=np.int64)
    cross, tree = [], []

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    inside: list[np.ndarray] = []
    for a, b in range_search(x, adjacency, np.flatnonzero(mine), least):
        same = mine[b]
        pair = np.column_stack([np.minimum(a[same], b[same]), np.maximum(a[same], b[same])])
        inside.append(pair[:, 0] * len(node) + pair[:, 1])
        cross.append(np.column_stack([node[a[~same]], node[b[~same]]]))
        if sum(map(len, inside)) > 4_000_000:
            inside = [np.unique(np.concatenate(inside))]
    pairs = np.unique(np.concatenate(inside)) if inside else np.zeros(0, dtype=np.int64)
    a, b = pairs // max(1, len(node)), pairs % max(1, len(node))
    np.add.at(count, a, weight[b])
    np.add.at(count, b, weight[a])
    for i, j in zip(a.tolist(), b.tolist()):
        i, j = find(i), find(j)
        if i != j:
            root[max(i, j)] = min(i, j)
            tree.append((node[i], node[j]))
    own = np.flatnonzero(mine & (count > 0))
    out = [np.column_stack([np.zeros(len(own), dtype=np.int64), node[own], count[own]])]
    if tree:
        t = np.array(tree, dtype=np.int64)
        out.append(np.column_stack([np.ones(len(t), dtype=np.int64), t]))
    if cross:
        c = np.vstack(cross)
        c = np.unique(np.column_stack([c.min(1), c.max(1)]), axis=0) if len(c) else c
        out.append(np.column_stack([np.full(len(c), 2, dtype=np.int64), c]))
    return pd.DataFrame(np.vstack(out), columns=["kind", "a", "b"])


def _placed(batches: Iterator[pa.RecordBatch], c: np.ndarray, overlap: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        if not b.num_rows:
            continue
        s = matrix(b.column("unit").to_pylist()) @ c.T
        k = min(overlap, len(c))
        top = np.argsort(-s, axis=1, kind="stable")[:, :k]
        many = pa.array(np.repeat(np.arange(b.num_rows), k))
        t = pa.Table.from_batches([b]).take(many).append_column("shard", pa.array(top.ravel(), pa.int64())).append_column("home", pa.array(np.repeat(top[:, 0], k), pa.int64()))
        yield from t.combine_chunks().to_batches()


def _weights_near(batches: Iterator[pa.RecordBatch], asked: np.ndarray, x: np.ndarray, least: float) -> Iterator[pa.RecordBatch]:
    for b in batches:
        if not b.num_rows:
            continue
        w = b.column("weight").to_numpy()
        near = (matrix(b.column("unit").to_pylist()) @ x.T) >= least
        yield pa.RecordBatch.from_arrays([pa.array(asked), pa.array((near * w[:, None]).sum(0).astype(np.int64))], names=["node", "true"])


def links(nodes: DataFrame, least: float, overlap: int, c: np.ndarray) -> tuple[DataFrame, DataFrame]:
    """((node, n) linked weight of nodes that have links, (a, b) links that span the components)."""
    placed = saved(nodes.mapInArrow(lambda it: _placed(it, c, overlap), "node long, unit binary, weight long, shard long, home long"))
    edges = placed.select("node", "unit", "shard").groupBy("shard").applyInPandas(_build, "node long, shard long, next array<long>")
    union = edges.select("node", F.explode("next").alias("to")).distinct().groupBy("node").agg(F.collect_list("to").alias("next"))
    whole = placed.join(union, "node", "left")
    found = saved(whole.groupBy("shard").applyInPandas(lambda g: _search(g, least), "kind long, a long, b long"))
    cross = saved(found.where("kind = 2").select("a", "b").distinct())
    w = nodes.select("node", "weight")
    sides = cross.select(F.col("a").alias("me"), F.col("b").alias("node")).unionAll(cross.select(F.col("b").alias("me"), F.col("a").alias("node")))
    over = sides.join(w, "node").select(F.col("me").alias("node"), F.col("weight").alias("n"))
    inside = found.where("kind = 0").select(F.col("a").alias("node"), F.col("b").alias("n"))
    counts = saved(inside.unionAll(over).groupBy("node").agg(F.sum("n").alias("n")))
    return counts, found.where("kind = 1").select("a", "b").unionAll(cross)


def _radii(batches: Iterator[pa.RecordBatch], c: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(home, angle) of each vector's nearest centroid, the widest angle of the batch for each."""
    unit = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300)
    for b in batches:
        if not b.num_rows:
            continue
        x = matrix(b.column("unit").to_pylist())
        home = (x @ c.T).argmax(1)
        angle = np.arccos(np.clip(np.einsum("nd,nd->n", x, unit[home]), -1, 1))
        used = np.unique(home)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array([angle[home == h].max() for h in used])], names=["home", "angle"])


def _reach(batches: Iterator[pa.RecordBatch], c: np.ndarray, radius: np.ndarray, least: float, salts: int) -> Iterator[pa.RecordBatch]:
    """(node, unit, weight, shard, salt, asks): each vector as a member of its home for every salt, and as one that asks in all shards it can have links in."""
    unit = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300)
    for b in batches:
        for at in range(0, b.num_rows, 1024):
            part = b.slice(at, 1024)
            x = matrix(part.column("unit").to_pylist())
            home = (x @ c.T).argmax(1)
            # two vectors within the angle: their angles to a centroid differ by no more than it
            may = np.arccos(np.clip(x @ unit.T, -1, 1)) <= radius + math.acos(least) + 1e-6
            salt = np.mod(part.column("node").to_numpy(), salts)
            row, shard = np.nonzero(may)
            rows = np.concatenate([np.repeat(np.arange(len(x)), salts), row])
            out = pa.Table.from_batches([part]).take(pa.array(rows))
            columns = {
                "shard": np.concatenate([np.repeat(home, salts), shard]),
                "salt": np.concatenate([np.tile(np.arange(salts), len(x)), salt[row]]),
                "asks": np.concatenate([np.zeros(len(x) * salts, dtype=bool), np.ones(len(row), dtype=bool)]),
            }
            for name, v in columns.items():
                out = out.append_column(name, pa.array(v))
            yield from out.combine_chunks().to_batches()


def _compared(group: pd.DataFrame, least: float) -> pd.DataFrame:
    """kind 0: (node, weight of what it links with among the members), 1: links of a spanning forest."""
    member, asks = group[~group["asks"]], group[group["asks"]]
    empty = np.zeros((0, 3), dtype=np.int64)
    out = [empty]
    if len(member) and len(asks):
        x, m, w = matrix(member["unit"]), member["node"].to_numpy(), member["weight"].to_numpy()
        q, n = matrix(asks["unit"]), asks["node"].to_numpy()
        names = np.unique(np.concatenate([m, n]))
        root = list(range(len(names)))

        def find(i: int) -> int:
            while root[i] != i:
                root[i] = root[root[i]]
                i = root[i]
            return i

        at_m, at_n, tree = np.searchsorted(names, m), np.searchsorted(names, n), []
        for at in range(0, len(q), 256):
            near = (q[at : at + 256] @ x.T >= least) & (n[at : at + 256, None] != m)
            count = (near * w).sum(1)
            own = np.flatnonzero(count)
            out.append(np.column_stack([np.zeros(len(own), dtype=np.int64), n[at + own], count[own]]))
            for i, j in np.argwhere(near).tolist():
                i, j = find(at_n[at + i]), find(at_m[j])
                if i != j:
                    root[max(i, j)] = min(i, j)
                    tree.append((names[i], names[j]))
        if tree:
            t = np.array(tree, dtype=np.int64)
            out.append(np.column_stack([np.ones(len(t), dtype=np.int64), t]))
    return pd.DataFrame(np.vstack(out), columns=["kind", "a", "b"])


def exact_links(nodes: DataFrame, least: float, c: np.ndarray) -> tuple[DataFrame, DataFrame]:
    """links() by comparing every node with the members of all shards whose centroid and radius allow the cosine, in blocks: slow, but whole."""
    radius = np.full(len(c), -np.inf)
    for r in nodes.mapInArrow(lambda it: _radii(it, c), "home long, angle double").groupBy("home").agg(F.max("angle").alias("angle")).collect():
        radius[r["home"]] = r["angle"]
    salts = max(1, math.ceil(nodes.count() / ASKED))
    placed = nodes.mapInArrow(lambda it: _reach(it, c, radius, least, salts), "node long, unit binary, weight long, shard long, salt long, asks boolean")
    found = saved(placed.groupBy("shard", "salt").applyInPandas(lambda g: _compared(g, least), "kind long, a long, b long"))
    counts = saved(found.where("kind = 0").groupBy(F.col("a").alias("node")).agg(F.sum("b").alias("n")))
    return counts, found.where("kind = 1").select("a", "b")


def audit(nodes: DataFrame, counts: DataFrame, least: float) -> float:
    """Share of the true linked weight that was found, over all and as a mean over the nodes with links, the lesser; of AUDIT nodes compared with all in blocks. 1 if there is none."""
    picked = bounded_sample(nodes.withColumn("all", F.lit(1)), ["all"], "node", AUDIT)
    asked = nodes.join(F.broadcast(picked.select("node")), "node").select("node", "unit").toPandas().sort_values("node")
    if asked.empty:
        return 1.0
    ids, x = asked["node"].to_numpy(), matrix(asked["unit"])
    true = nodes.mapInArrow(lambda it: _weights_near(it, ids, x, least), "node long, true long").groupBy("node").agg(F.sum("true").alias("true"))
    own = nodes.select("node", "weight")
    got = true.join(own, "node").join(counts, "node", "left").select((F.col("true") - F.col("weight")).alias("t"), F.coalesce("n", F.lit(0)).alias("n"))
    r = got.agg(F.sum("t").alias("t"), F.sum(F.least("t", "n")).alias("n"), F.avg(F.when(F.col("t") > 0, F.least("t", "n") / F.col("t"))).alias("each")).first()
    return 1.0 if not r["t"] else min(r["n"] / r["t"], r["each"])


def near_duplicates(vectors: DataFrame, *, least: float = 0.9) -> DataFrame:
    """(vec_id, n_links, component_id, kept, recall) for every row of vectors (vec_id, embedding).

    Rows with a cosine of `least` or more, in double precision, are linked; n_links counts the other rows. Vectors that
    are null or zero or hold null or non-finite components link with nothing, nor do those of another length than the
    table's most frequent one. Equal vectors are one node with a weight, so a hot vector costs nothing more. Shards are the clusters of
    centroids fitted on a bounded sample; each node is indexed in its `overlap` nearest ones and searched for in the
    first. Pairs whose ends share that home are counted where they are found; only pairs across homes are sent on. The
    recall, audited against brute force, is a column; below ENOUGH the overlap is widened, and if that isn't enough, all
    nodes are searched for exactly. A recall below DEMANDED even then is an error.
    """
    width = usual_width(vectors)
    rows = saved(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").mapInArrow(lambda it: _units(it, width), "vec_id long, unit binary"))
    rows = rows.withColumn("node", F.when(F.col("unit").isNotNull(), F.xxhash64("unit")))
    nodes = saved(rows.where("node is not null").groupBy("node").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("weight"), F.first("unit").alias("unit")))
    names = nodes.select("node", F.col("vec_id").alias("least_id"), "weight")
    n = nodes.count()
    body = nodes.select("node", "unit", "weight")
    recall, counts, spanning = 1.0, None, None
    if n:
        picked = bounded_sample(body.withColumn("all", F.lit(1)), ["all"], "node", min(SAMPLE, max(1024, n // 8)))
        x = matrix(body.join(F.broadcast(picked.select("node")), "node").toPandas().sort_values("node")["unit"])
        c = centroids(x, max(1, min(MOST_SHARDS, len(x), math.ceil(n / SHARD))))
        for overlap in OVERLAPS:
            counts, spanning = links(body, least, overlap, c)
            recall = audit(body, counts, least)
            if recall >= ENOUGH or overlap >= len(c):
                break
        if recall < ENOUGH:
            counts, spanning = exact_links(body, least, c)
            recall = audit(body, counts, least)
            if recall < DEMANDED:
                raise RuntimeError(f"the exact search has a recall of {recall}")
    if counts is None:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"), F.lit(recall).alias("recall"))
    top = components(spanning, "a", "b")
    by = saved(names.join(top, "node", "left").withColumn("top", F.coalesce("component", "node")))
    ids = saved(by.groupBy("top").agg(F.min("least_id").alias("component_id")))
    named = saved(by.join(ids, "top").join(counts, "node", "left").select("node", "component_id", (F.coalesce("n", F.lit(0)) + F.col("weight") - 1).alias("n_links")))
    out = rows.select("vec_id", "node").join(named, "node", "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (component == F.col("vec_id")).alias("kept"), F.lit(recall).alias("recall"))
