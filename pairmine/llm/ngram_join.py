"""Exact Jaccard join of word shingles by prefix filters under several global orders.

A document is its set of shingle hashes. Two sets of like size that reach the similarity share a token of their
prefixes, whatever global order the tokens stand in. Candidates meet in the prefixes of the first order, in which tokens
of many documents come last; then they must also share a prefix token under two other orders; what is left is compared
whole. Equal sets are one node throughout.

Nodes of a token's posting list meet in the group of the list's least hashed node. The lists of a family of near copies
hold much the same nodes, so they have few such groups between them, and a node's set goes to each of its groups once
instead of once for each token or pair. Nodes of long lists are first compared with the leaders of groups that share
minima of hashes, and what links becomes a component; a group then compares nodes of different components only, first by
parity bitmaps: a bit holds whether a set has an odd number of the tokens that fall on it, so two bitmaps differ in at
most as many bits as the sets differ in tokens. A large group is cut into blocks, and pairs of blocks are compared.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import free, parts_for, saved
from .components import components
from .wordhash import lean, mix64, shingles, slices

#: Words of a shingle and least similarity in hundredths, as the query has them.
WORDS, PERCENT = 4, 85
#: In posting lists up to this length, nodes stay only if sizes and positions allow a pair of them.
PAIRED = 8
#: Groups that a node of a longer list is put into, each by MINIMA least hashes.
BANDS, MINIMA = 8, 2
#: Ways in which the bands pick their groups' leaders: bands of one way mostly agree on the leader of near copies.
LEADERS = 2
#: Nodes, and shingles of all of them, that a block of a group holds.
BLOCK_NODES, BLOCK_SHINGLES = 2048, 2 << 20
#: Words of 64 bits of a set's parity bitmap.
BITS = 16
#: A token is common from so many documents on; the most common ones, up to MOST_COMMON, come last in the first order.
COMMON, MOST_COMMON = 16, 1 << 20
#: Rows that a hint may broadcast.
BROADCAST = 500_000
#: Bytes of text that are worked on together.
SLICE = 3 << 20
_KEEP = np.uint64((1 << 48) - 1)


def counted(tokens: np.ndarray, buckets: int) -> np.ndarray:
    """What tokens are counted by: their bucket, and three bytes of the rest. Tokens that fall together only stand later in the first order."""
    n = np.uint64(buckets)
    return (tokens // n & np.uint64(0xFFFFFF)) * n + tokens % n


def need(n: np.ndarray | int, percent: int) -> np.ndarray | int:
    """Least overlap of a set of n with any that is similar enough."""
    return (percent * n + 99) // 100


def set_id(tokens: np.ndarray) -> int:
    """64-bit name of a set; 0 only for the empty one."""
    if not len(tokens):
        return 0
    x = int(mix64(np.array([np.add.reduce(mix64(tokens + np.uint64(0x51ED))) + np.uint64(len(tokens))], dtype=np.uint64)).view(np.int64)[0])
    return x or 1


def in_order(tokens: np.ndarray, order: int, common: tuple[np.ndarray, int] | None = None) -> np.ndarray:
    """tokens as the global order has them: by a mixed hash, and in order 0 the common ones last. common: what they are counted by, sorted, and the buckets."""
    key = mix64(tokens ^ np.uint64((order + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
    if order == 0 and common is not None and len(common[0]):
        as_counted = counted(tokens, common[1])
        at = np.minimum(np.searchsorted(common[0], as_counted), len(common[0]) - 1)
        return tokens[np.lexsort((key, common[0][at] == as_counted))]
    return tokens[np.argsort(key, kind="stable")]


def prefix(tokens: np.ndarray, percent: int) -> np.ndarray:
    return tokens[: len(tokens) - need(len(tokens), percent) + 1] if len(tokens) else tokens


def _dealt(bucket: np.ndarray, buckets: int, columns: dict[str, np.ndarray]) -> pa.RecordBatch:
    """Rows packed as one row a bucket, each column the bytes of its part."""
    order = np.argsort(bucket, kind="stable")
    ends = np.searchsorted(bucket[order], np.arange(buckets + 1), "left")
    used = np.flatnonzero(np.diff(ends))
    out = [pa.array(used.astype(np.int32))]
    for c in columns.values():
        c = c[order]
        out.append(pa.array([c[ends[i] : ends[i + 1]].tobytes() for i in used], pa.binary()))
    return pa.RecordBatch.from_arrays(out, names=["bucket", *columns])


def _packed(numbers: np.ndarray, width: int) -> np.ndarray:
    """Numbers as rows of their `width` low bytes."""
    return np.ascontiguousarray(numbers.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, :width]


def _unpacked(data: bytes, width: int) -> np.ndarray:
    out = np.zeros((len(data) // width, 8), dtype=np.uint8)
    out[:, :width] = np.frombuffer(data, dtype=np.uint8).reshape(-1, width)
    return out.view("<u8").ravel()


def _token_counts(batches: Iterator[pa.RecordBatch], k: int, buckets: int) -> Iterator[pa.RecordBatch]:
    """Tokens of distinct sets, dealt by the token: those that one of the run's sets has, and those of several with how many."""
    lean()
    n = np.uint64(buckets)
    for b in slices(batches, most=SLICE):
        seen: dict[int, np.ndarray] = {}
        for _, s in shingles(b.column("text"), k):
            seen[set_id(s)] = counted(s, buckets)
        if not seen:
            continue
        tokens, counts = np.unique(np.concatenate(list(seen.values())), return_counts=True)
        del seen
        for several in (False, True):
            some = (counts > 1) == several
            t = tokens[some]
            more = counts[some].astype(np.uint32) if several else np.zeros(len(t), dtype=np.uint8)[:, None][:, :0]
            yield _dealt((t % n).astype(np.int64), buckets, {"tokens": _packed(t // n, 3), "counts": more})


def _common(batches: Iterator[pa.RecordBatch], least: int, buckets: int) -> Iterator[pa.RecordBatch]:
    """(token, count) of the tokens that reach `least` in this partition, which has all of its tokens' rows."""
    lean()
    tokens, counts, held = [], [], 0
    for b in batches:
        for i in range(b.num_rows):
            t = _unpacked(b.column("tokens")[i].as_py(), 3) * np.uint64(buckets) + np.uint64(b.column("bucket")[i].as_py())
            c = b.column("counts")[i].as_py()
            tokens.append(t)
            counts.append(np.frombuffer(c, dtype=np.uint32) if c else np.ones(len(t), dtype=np.uint32))
            held += len(t)
            if held > 1_000_000 + 2 * len(tokens[0]):
                tokens, counts = _added(tokens, counts)
                held = 0
    if tokens:
        tokens, counts = _added(tokens, counts)
        hot = counts[0] >= least
        yield pa.RecordBatch.from_arrays([pa.array(tokens[0][hot].astype(np.int64)), pa.array(counts[0][hot].astype(np.int64))], names=["token", "count"])


def _added(tokens: list[np.ndarray], counts: list[np.ndarray]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    t, c = np.concatenate(tokens), np.concatenate(counts)
    order = np.argsort(t)
    t = t[order]
    start = np.flatnonzero(np.r_[True, t[1:] != t[:-1]]) if len(t) else np.zeros(0, dtype=np.int64)
    total = np.add.reduceat(c[order], start) if len(t) else c
    return [t[start]], [np.minimum(total, 1 << 31).astype(np.uint32)]


def common_tokens(docs: DataFrame, k: int, parts: int) -> tuple[np.ndarray, int]:
    """(what the most common tokens are counted by, sorted, MOST_COMMON at most; the buckets). Any choice gives the same links: it only sets the order."""
    buckets = 4 * parts
    dealt = docs.select("text").mapInArrow(partial(_token_counts, k=k, buckets=buckets), "bucket int, tokens binary, counts binary")
    hot = saved(dealt.repartition(parts, "bucket").mapInArrow(partial(_common, least=COMMON, buckets=buckets), "token long, count long"))
    least = COMMON
    while hot.where(F.col("count") >= least).count() > MOST_COMMON:
        least *= 2
    got = hot.where(F.col("count") >= least).select("token").toPandas()["token"].to_numpy(dtype=np.int64)
    return np.sort(got.astype(np.uint64)), buckets


#: The columns of a posting: bytes of each. Tokens are told apart by five bytes beside their bucket, which can only add
#: candidates; a position counts as 65,535 at most, which can only let more through.
WIDTHS = {"tokens": 5, "nodes": 8, "sizes": 4, "positions": 2}


def _postings(batches: Iterator[pa.RecordBatch], k: int, percent: int, buckets: int, common: tuple[np.ndarray, int]) -> Iterator[pa.RecordBatch]:
    """(token, node, size, position) of the prefixes in the first order, dealt by the token, a run's equal sets as one; and (id, node, size) of all documents.

    Document rows have what, the row's kind, above 0: 1 with an id, 2 for a null id.
    """
    lean()
    turn, n_buckets = 0, np.uint64(buckets)
    for b in slices(batches, most=SLICE):
        seen: dict[int, np.ndarray] = {}
        sizes: dict[int, int] = {}
        info = []
        for _, s in shingles(b.column("text"), k):
            node = set_id(s)
            info.append((node, len(s)))
            if node and node not in seen:
                seen[node], sizes[node] = prefix(in_order(s, 0, common), percent), len(s)
        ids = b.column("doc_id")
        null = ids.is_null().to_numpy(zero_copy_only=False)
        values = ids.fill_null(0).to_numpy()
        nodes, n = np.array([x[0] for x in info], dtype=np.int64), np.array([x[1] for x in info], dtype=np.int32)
        for what, some in ((1, ~null), (2, null)):
            if some.any():
                turn += 1
                at = int(mix64(np.array([int(nodes[0]) % (1 << 62) + turn], dtype=np.uint64))[0] % n_buckets)
                cols = (values[some].astype(np.uint64), nodes[some], n[some], np.zeros(0, np.int32))
                yield pa.RecordBatch.from_arrays([pa.array([at], pa.int32()), pa.array([what], pa.int32()), *[pa.array([c.tobytes()], pa.binary()) for c in cols]], names=["bucket", "what", *WIDTHS])
        if not seen:
            continue
        m = np.array([len(p) for p in seen.values()])
        tokens = np.concatenate(list(seen.values()))
        columns = {
            "tokens": tokens // n_buckets,
            "nodes": np.repeat(np.array(list(seen), dtype=np.int64), m).view(np.uint64),
            "sizes": np.repeat(np.array(list(sizes.values()), dtype=np.uint64), m),
            "positions": np.minimum(np.concatenate([np.arange(x) for x in m]), 0xFFFF).astype(np.uint64),
        }
        del seen
        out = _dealt((tokens % n_buckets).astype(np.int64), buckets, {c: _packed(v, WIDTHS[c]) for c, v in columns.items()})
        yield pa.RecordBatch.from_arrays([out.column(0), pa.array(np.zeros(out.num_rows, dtype=np.int32)), *out.columns[1:]], names=["bucket", "what", *WIDTHS])


def _may(na: np.ndarray, nb: np.ndarray, pa_: np.ndarray, pb: np.ndarray, percent: int) -> np.ndarray:
    """Whether sets of sizes na, nb whose first common token stands at pa_, pb can reach the similarity."""
    small, large = np.minimum(na, nb), np.maximum(na, nb)
    most = 1 + np.minimum(na - 1 - pa_, nb - 1 - pb)
    return (100 * small >= percent * large) & ((100 + percent) * most >= percent * (na + nb))


def _candidates(batches: Iterator[pa.RecordBatch], percent: int, paired: int) -> Iterator[pa.RecordBatch]:
    """kind 1: (group, node, size, 1 for a long list) of the posting lists of this partition; 2 and 3: documents (id, node, size), 3 with a null id."""
    lean()
    cols: list[list[np.ndarray]] = [[] for _ in WIDTHS]
    kinds = (np.uint64, np.int64, np.int32, np.int32)
    for b in batches:
        for i in range(b.num_rows):
            what, bucket = b.column("what")[i].as_py(), b.column("bucket")[i].as_py()
            raw = [b.column(c)[i].as_py() for c in WIDTHS]
            if what:
                a, n, x = (np.frombuffer(r, dtype=t) for r, t in zip(raw[:3], kinds))
                yield from _rows(1 + what, a.view(np.int64), n, x, np.zeros(len(a), dtype=np.int64))
                continue
            for c, r, (name, width), t in zip(cols, raw, WIDTHS.items(), kinds):
                v = _unpacked(r, width)
                # a partition holds few buckets: the bucket's low bits beside the token tell them apart
                c.append(v | np.uint64((bucket & 0xFFFFFF) << 40) if name == "tokens" else v.view(np.int64) if name == "nodes" else v.astype(t))
    if not cols[0]:
        return
    token, node, size, pos = (np.concatenate(c) for c in cols)
    del cols
    order = np.lexsort((node, token))
    token, node = token[order], node[order]
    keep = np.ones(len(token), dtype=bool)
    keep[1:] = (token[1:] != token[:-1]) | (node[1:] != node[:-1])
    token, node, order = token[keep], node[keep], order[keep]
    size, pos = size[order].astype(np.int64), pos[order].astype(np.int64)
    start = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    length = np.diff(np.r_[start, len(token)])
    stays = np.repeat(length > paired, length)
    for m in range(2, paired + 1):
        s = start[length == m]
        for i in range(m):
            for j in range(i + 1, m):
                ok = _may(size[s + i], size[s + j], pos[s + i], pos[s + j], percent)
                stays[s[ok] + i] = stays[s[ok] + j] = True
    long_ = np.repeat(length > paired, length)[stays]
    token, node, size = token[stays], node[stays], size[stays]
    if not len(token):
        return
    start = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    least = np.minimum.reduceat(mix64(node.view(np.uint64)), start)
    group = np.repeat(least, np.diff(np.r_[start, len(token)])).view(np.int64)
    order = np.lexsort((~long_, node, group))
    group, node, size, long_ = group[order], node[order], size[order], long_[order]
    first = np.r_[True, (group[1:] != group[:-1]) | (node[1:] != node[:-1])]
    yield from _rows(1, group[first], node[first], size[first], long_[first])


def _rows(kind: int, *values: np.ndarray) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(values[0]), 50_000):
        part = [pa.array(v[at : at + 50_000].astype(np.int64)) for v in values]
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part[0]), kind, dtype=np.int32)), *part], names=["kind", "a", "b", "x", "y"])


def parities(tokens: np.ndarray) -> np.ndarray:
    """BITS words of a set's parity bitmap."""
    at = (mix64(tokens ^ np.uint64(0xB175)) % np.uint64(64 * BITS)).astype(np.int64)
    odd = (np.bincount(at, minlength=64 * BITS) & 1).astype(np.uint8)
    return np.packbits(odd, bitorder="little").view("<i8")


def _whole(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """(node, size, bands: hashes of MINIMA least hashes, bits: parity bitmap, tokens: the whole set by 48 bits)."""
    lean()
    for b in slices(batches, most=SLICE):
        got: dict[int, tuple] = {}
        for _, s in shingles(b.column("text"), k):
            node = set_id(s)
            if node and node not in got:
                minima = np.array([in_order_min(s, 3 + i) for i in range(BANDS * MINIMA)], dtype=np.uint64).reshape(BANDS, MINIMA)
                bands = mix64(minima[:, 0] + mix64(minima[:, 1:]).sum(1, dtype=np.uint64)).view(np.int64)
                whole = np.unique(s & _KEEP)
                got[node] = (len(s), bands, parities(whole).tobytes(), _packed(whole, 6).tobytes())
        v = list(got.values())
        yield pa.RecordBatch.from_arrays(
            [pa.array(list(got), pa.int64()), pa.array([x[0] for x in v], pa.int64()), pa.array([x[1] for x in v], pa.list_(pa.int64())), *[pa.array([x[i] for x in v], pa.binary()) for i in (2, 3)]],
            names=["node", "size", "bands", "bits", "tokens"],
        )


def in_order_min(tokens: np.ndarray, order: int) -> np.uint64:
    """The least mixed hash of an order."""
    return mix64(tokens ^ np.uint64((order + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)).min()


class Whole:
    """A set of 48-bit tokens with its prefixes in the other orders."""

    def __init__(self, data: bytes, percent: int) -> None:
        self.tokens, self.percent, self._short = _unpacked(data, 6), percent, None

    def short(self) -> list[np.ndarray]:
        if self._short is None:
            self._short = [np.sort(prefix(in_order(self.tokens, o), self.percent)) for o in (1, 2)]
        return self._short

    def near(self, other: Whole) -> bool:
        """Whether the similarity is reached: the other orders' prefixes are asked first, then the whole sets."""
        if not all(_shared(a, b) for a, b in zip(self.short(), other.short())):
            return False
        common = _shared(self.tokens, other.tokens)
        return 100 * common >= self.percent * (len(self.tokens) + len(other.tokens) - common)


def _shared(s: np.ndarray, t: np.ndarray) -> int:
    if len(s) > len(t):
        s, t = t, s
    return int((t[np.minimum(np.searchsorted(t, s), len(t) - 1)] == s).sum())


def _verified(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    lean()
    for b in slices(batches, "ta"):
        keep = [Whole(x, percent).near(Whole(y, percent)) for x, y in zip(b.column("ta").to_pylist(), b.column("tb").to_pylist())]
        yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))


def _whole_sets(docs: DataFrame, nodes: DataFrame, names: DataFrame, k: int) -> DataFrame:
    """_whole() of the named nodes: texts are read once more, those of the nodes' least documents only."""
    ids = saved(names.join(nodes.hint("merge"), "node", "left_semi").select("doc_id").distinct())
    n = ids.count()
    texts = docs.join(F.broadcast(ids) if n <= BROADCAST else ids, "doc_id", "left_semi").select("text")
    sets = saved(texts.mapInArrow(partial(_whole, k=k), "node long, size long, bands array<long>, bits binary, tokens binary"))
    if sets.count() > n:  # ids that repeat
        sets = saved(sets.dropDuplicates(["node"]))
    free(ids)
    return sets


def _links(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs that reach the similarity."""
    ends = saved(pairs.select(F.col("a").alias("node")).unionAll(pairs.select(F.col("b").alias("node"))).distinct())
    few = ends.count() <= BROADCAST  # then only the sets that are asked for leave their place
    asked = sets.join(F.broadcast(ends) if few else ends, "node", "left_semi")
    one = lambda c: asked.select(F.col("node").alias(c), F.col("tokens").alias(f"t{c}")).hint("merge")
    out = saved(pairs.join(one("a"), "a").join(one("b"), "b").mapInArrow(partial(_verified, percent=percent), "a long, b long"))
    free(ends)
    return out


def _grouped(sets: DataFrame, nodes: DataFrame, percent: int) -> DataFrame:
    """Pairs of nodes with the leader of each group that shares a band: near copies meet in most of their bands."""
    rows = sets.select("node", "size", "bands").join(nodes.hint("merge"), "node", "left_semi").select("node", "size", F.posexplode("bands").alias("at", "band"))
    rows = saved(rows)
    lead = saved(rows.groupBy("at", "band").agg(F.min(F.struct(F.xxhash64("node", F.col("at") % LEADERS).alias("k"), "node", "size")).alias("m"), F.count("*").alias("n")).where("n > 1").select("at", "band", F.col("m.node").alias("a"), F.col("m.size").alias("x")))
    met = rows.join(lead.hint("merge"), ["at", "band"]).where("a <> node").where(100 * F.least("x", "size") >= percent * F.greatest("x", "size"))
    out = saved(met.select(F.least("a", "node").alias("a"), F.greatest("a", "node").alias("b")).distinct())
    free(rows, lead)
    return out


def _blocked(members: DataFrame, labels: DataFrame) -> DataFrame:
    """(g, lo, hi, node, block): for each group of more than one component, its members in each pair of blocks that they are compared in.

    A component too large for a block has blocks of its own, which aren't compared with each other; the other components
    share blocks. So a large family whose members are linked already costs its blocks times those of the few that aren't.
    """
    rows = members.join(labels.hint("merge"), "node", "left").select("g", "node", "size", F.coalesce("component", "node").alias("c"))
    open_ = rows.groupBy("g").agg(F.min("c").alias("x"), F.max("c").alias("y")).where("x <> y").select("g")
    rows = saved(rows.join(open_.hint("merge"), "g", "left_semi"))
    per = rows.groupBy("g", "c").agg((F.count("*") / F.lit(float(BLOCK_NODES)) + F.sum("size") / F.lit(float(BLOCK_SHINGLES))).alias("load"))
    per = saved(per.withColumn("own", F.when(F.col("load") > 1, F.ceil("load")).otherwise(0)))
    before = Window.partitionBy("g").orderBy("c").rowsBetween(Window.unboundedPreceding, -1)
    large = per.where("own > 0").select("g", "c", F.col("own").alias("n"), F.coalesce(F.sum("own").over(before), F.lit(0)).alias("at"))
    shape = per.groupBy("g").agg(F.ceil(F.sum(F.when(F.col("own") > 0, 0.0).otherwise(F.col("load")))).alias("mixed"), F.sum("own").alias("own"))
    placed = rows.join(shape.hint("merge"), "g").join(large.hint("merge"), ["g", "c"], "left")
    first = F.col("mixed") + F.col("at")
    block = F.when(F.col("n").isNotNull(), first + F.pmod(F.xxhash64("node"), F.col("n"))).otherwise(F.pmod(F.xxhash64("c"), F.greatest("mixed", F.lit(1))))
    placed = placed.select("g", "node", "size", "c", block.cast("int").alias("block"), (F.col("mixed") + F.col("own")).cast("int").alias("blocks"), first.alias("first"), "n")
    others = F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.col("n").isNull() | (j < F.col("first")) | (j >= F.col("first") + F.col("n")))
    placed = placed.select("g", "node", "size", "c", "block", F.explode(others).alias("j"))
    return placed.select("g", F.least("block", "j").alias("lo"), F.greatest("block", "j").alias("hi"), "block", "node", "size", "c")


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each (g, lo, hi), from rows sorted by them."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        key = np.stack([b.column(c).to_numpy() for c in ("g", "lo", "hi")])
        cuts = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(0)) + 1
        for x, y in zip([0, *cuts.tolist()], [*cuts.tolist(), b.num_rows]):
            now = tuple(key[:, x].tolist())
            if held and now != last:
                yield pa.Table.from_batches(held)
                held = []
            held.append(b.slice(x, y - x))
            last = now
    if held:
        yield pa.Table.from_batches(held)


def _meetings(t: pa.Table, percent: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(i, js, labels) for each row i of a run and the rows js behind it by size that it may be linked with: other labels, the other block, and bitmaps that allow it.

    labels are the components as numbers; who changes them changes what comes later.
    """
    size = t.column("size").to_numpy()
    order = np.argsort(size, kind="stable")
    size = size[order]
    labels = np.unique(t.column("c").to_numpy(), return_inverse=True)[1]
    two = t.column("lo")[0] != t.column("hi")[0]
    block = t.column("block").to_numpy()[order]
    bits = np.frombuffer(b"".join(t.column("bits").to_pylist()), dtype=np.uint64).reshape(-1, BITS)[order]
    ends = np.searchsorted(size, size * 100 // percent, "right")
    for i in range(len(order)):
        js = np.arange(i + 1, ends[i])
        if two:
            js = js[block[js] != block[i]]
        js = js[labels[order[js]] != labels[order[i]]]
        if len(js):
            differ = np.bitwise_count(bits[js] ^ bits[i]).sum(1, dtype=np.int64)
            js = js[(100 + percent) * differ <= (100 - percent) * (size[js] + size[i])]
            if len(js):
                yield order[i], order[js], labels


def _alike(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    """The rows of runs that may be linked with another one of theirs."""
    lean()
    names = ["g", "lo", "hi", "block", "node", "size", "c"]
    for t in _runs(batches):
        some = np.zeros(t.num_rows, dtype=bool)
        for i, js, _ in _meetings(t, percent):
            some[i] = True
            some[js] = True
        if some.any():
            yield from t.select(names).filter(pa.array(some)).combine_chunks().to_batches()


def _near(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    """Links (a, b) of each run: enough of them that its linked rows are connected."""
    lean()
    for t in _runs(batches):
        node, data = t.column("node").to_numpy(), t.column("tokens")
        sets: dict[int, Whole] = {}

        def whole(i: int, sets: dict[int, Whole] = sets, data: pa.ChunkedArray = data) -> Whole:
            if i not in sets:
                sets[i] = Whole(data[i].as_py(), percent)
            return sets[i]

        links = []
        for i, js, labels in _meetings(t, percent):
            for j in js.tolist():
                if labels[i] != labels[j] and whole(i).near(whole(j)):
                    links.append((node[i], node[j]))
                    labels[labels == labels[j]] = labels[i]
        if links:
            ends = np.array(links, dtype=np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(ends[:, 0]), pa.array(ends[:, 1])], names=["a", "b"])


def _compared(members: DataFrame, labels: DataFrame, sets: DataFrame, percent: int, parts: int) -> DataFrame:
    """Links (a, b) between components of a group. Bitmaps go to the groups first, and whole sets only of what they leave."""
    row = "g long, lo int, hi int, block int, node long, size long, c long"

    def together(rows: DataFrame, *columns: str) -> DataFrame:
        rows = rows.join(sets.select("node", *columns).hint("merge"), "node")
        return rows.repartition(parts, "g", "lo", "hi").sortWithinPartitions("g", "lo", "hi")

    left = saved(together(_blocked(members, labels), "bits").mapInArrow(partial(_alike, percent=percent), row))
    return saved(together(left, "bits", "tokens").mapInArrow(partial(_near, percent=percent), "a long, b long"))


def join(docs: DataFrame, *, n_words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row of docs (doc_id, text).

    Documents whose sets of n_words-word shingles have a Jaccard similarity of percent / 100 or more are linked; a
    component's id is its least doc_id. A text of fewer words is one shingle. Null, empty and blank texts link with
    nothing. Rows of equal texts are one node, so a repeated row costs nothing more. A null doc_id has a null component.
    Shingles stand as 64-bit hashes and are compared by 48 bits of them.
    """
    parts = parts_for(docs)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    common = common_tokens(docs, n_words, parts)
    dealt = docs.mapInArrow(partial(_postings, k=n_words, percent=percent, buckets=4 * parts, common=common), "bucket int, what int, tokens binary, nodes binary, sizes binary, positions binary")
    found = saved(dealt.repartition(parts, "bucket").mapInArrow(partial(_candidates, percent=percent, paired=PAIRED), "kind int, a long, b long, x long, y long"))
    info = saved(found.where("kind > 1").select(F.when(F.col("kind") == 2, F.col("a")).alias("doc_id"), F.col("x").alias("n"), F.col("b").alias("node")))
    names = saved(info.where("node <> 0").groupBy("node").agg(F.min("doc_id").alias("doc_id")).where("doc_id is not null"))
    members = saved(found.where("kind = 1").groupBy(F.col("a").alias("g"), F.col("b").alias("node")).agg(F.max("x").alias("size"), F.max("y").alias("long")))
    free(found)
    crowd = saved(members.where("long = 1").select("node").distinct())
    sets = _whole_sets(docs, members.select("node").distinct(), names, n_words)
    links = _links(_grouped(sets, crowd, percent), sets, percent)
    labels = saved(components(links, "a", "b"))
    more = _compared(members, labels, sets, percent, parts)
    free(sets, members, crowd)
    if not more.isEmpty():
        labels = saved(components(links.unionAll(more), "a", "b"))
    by = saved(labels.withColumnRenamed("component", "top").join(names.hint("merge"), "node"))
    least = saved(by.groupBy("top").agg(F.min("doc_id").alias("component_id")))
    linked = saved(by.join(least.hint("merge"), "top").select("node", "component_id"))
    named = saved(names.join(linked.hint("merge"), "node", "left").select("node", F.coalesce("component_id", "doc_id").alias("component_id")))
    free(links, more, labels, by, least, linked, names)
    out = info.join(named.hint("merge"), "node", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"))


def keep_one(docs: DataFrame, *, n_words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """docs with one document of each component, that of the least doc_id; columns stay.

    Documents without words, or without doc_id, stay. Rows that repeat a kept doc_id and its text are one document. Of a
    doc_id with several texts, one counts by its id and the others as larger than any other id.
    """
    found = saved(join(docs.select("doc_id", "text"), n_words=n_words, percent=percent))
    if found.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").isEmpty():
        gone = saved(found.where("doc_id <> component_id").select("doc_id").distinct())
        return docs.join(F.broadcast(gone) if gone.count() <= BROADCAST else gone, "doc_id", "left_anti").select(*docs.columns)
    h = F.xxhash64("text", F.length("text"))
    first = saved(docs.where("doc_id is not null").groupBy("doc_id").agg(F.min(h).alias("__h")))
    own = F.when(h == F.col("__h"), F.col("doc_id").cast("long")).otherwise(F.lit(1 << 62) + F.pmod(F.xxhash64("doc_id", h), F.lit(1 << 62)))
    rows = docs.join(first.hint("merge"), "doc_id", "left").withColumn("__id", F.when(F.col("doc_id").isNotNull(), own))
    found = saved(join(rows.select(F.col("__id").alias("doc_id"), "text"), n_words=n_words, percent=percent))
    gone = saved(found.where("doc_id <> component_id").select(F.col("doc_id").alias("__id")).distinct())
    kept = rows.join(F.broadcast(gone) if gone.count() <= BROADCAST else gone, "__id", "left_anti")
    once = kept.where("__id is not null").dropDuplicates(["__id"])
    return once.unionByName(kept.where("__id is null")).select(*docs.columns)
