"""Documents whose word shingles overlap: a similarity join over count vectors.

Shingles are hashed into GROUPS groups; a document's point counts its distinct shingles in each. No two
documents can share more than the sum of the smaller counts, and no document can share more with any in a box
than the sum of the smaller of its counts and the box's upper corner. That is how two packed trees of boxes are walked
together: pairs of boxes that pass the bound give pairs of their children, down to pairs of points, and only those are verified.
Points of many dimensions all overlap, so the trees' top level is a partition that loses no pair: two
sets of the wanted similarity share one of their first (n - needed + 1) shingles in any common order. The
order puts shingles first that few documents hold, by a sketch of fixed size over all of them.

1. every text: set hash, size, point; sketch of how many documents hold a shingle.
2. prefix shingles meet (those that the same documents hold count as one). Each such bucket is a tree, or, beyond BLOCK points,
   several by size and hash, each pair of which is walked.
3. of the pairs that come out of the trees a forest, the likeliest first, is verified on the texts and groups are merged; so a large
   group of near copies costs about one pair a document. Then all pairs that come out across the new groups are verified.
4. links are only inside groups now: for the number of links each group's points are trees again, and every pair that comes out is
   verified beside its texts' shingles. Pairs are counted where they are found, never written.

Texts with equal sets are one node (named by a 64-bit hash of the set), however many there are.

Defined cases: null, empty and wordless texts have no shingles and link with nothing, not even each
other; rows with equal sets are linked; a null doc_id never names a component unless it has no other (then
null); other columns are ignored."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .components import components
from .wordspans import LOWER, NON_SPACE, Words, _mix, signed

WORDS, PERCENT, GROUPS, CELL_BITS = 5, 80, 256, 18
#: Counts are kept in bytes; one that reaches this bounds nothing.
FULL = 255
#: Points of one tree, and their shingles; a larger bucket is searched as pairs of trees. Children of a box.
BLOCK, BLOCK_SHINGLES, FAN = 1024, 1 << 19, 4
#: Pairs of boxes or points that are bounded at once.
CHUNK = 1 << 14
#: Partners that are compared with one copy of a text.
SHARE = 256


#: Normal vectors of planes that order points.
PLANES = np.random.default_rng(13).choice(np.array([-1, 1], np.float32), (GROUPS, 12))


def needed(a, b, percent: int = PERCENT):
    """The smallest intersection of sets of these sizes that links them."""
    return -(-percent * (a + b) // (100 + percent))


def shingle_sets(buf: np.ndarray, offs: np.ndarray, words: int = WORDS) -> Iterator[np.ndarray]:
    """For each text its distinct shingles' hashes, sorted."""
    w = Words(buf, offs, NON_SPACE, LOWER)
    counts = w.counts()
    full = w.runs(w.window_starts(words), words)
    at = np.concatenate([[0], np.cumsum(np.maximum(counts - words + 1, 0))])
    for k, n in enumerate(counts):
        if n >= words:
            h = np.sort(full[at[k] : at[k + 1]])
            yield h[np.concatenate([[True], h[1:] != h[:-1]])]
        else:
            yield w.runs(w.first[k : k + 1], int(n)) if n else np.zeros(0, np.uint64)


def set_hash(h: np.ndarray) -> int:
    with np.errstate(over="ignore"):
        return int(_mix(np.array([_mix(h).sum(dtype=np.uint64) + np.uint64(len(h))], np.uint64)).view(np.int64)[0])


POINTS = "doc_id long, fp long, node long, n int, point binary, cells binary"


def _points(words: int):
    def run(it):
        cells = np.zeros(1 << CELL_BITS, np.int64)
        for rows, buf, offs in common.batches(it):
            node, size, point, held = [], [], [], []
            for h in shingle_sets(buf, offs, words):
                held.append((h >> np.uint64(64 - CELL_BITS)).astype(np.int64))
                node.append(set_hash(h))
                size.append(len(h))
                point.append(np.minimum(np.bincount((h & np.uint64(GROUPS - 1)).astype(np.int64), minlength=GROUPS), FULL).astype(np.uint8).tobytes())
            cells += np.bincount(np.concatenate(held), minlength=1 << CELL_BITS)
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("fp"), pa.array(node, pa.int64()), pa.array(size, pa.int32()), pa.array(point, pa.binary()), pa.nulls(len(node), pa.binary())], names=["doc_id", "fp", "node", "n", "point", "cells"])
        if cells.any():
            none = [pa.nulls(1, t) for t in (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary())]
            yield pa.RecordBatch.from_arrays([*none, pa.array([np.minimum(cells, 2**32 - 1).astype(np.uint32).tobytes()], pa.binary())], names=["doc_id", "fp", "node", "n", "point", "cells"])

    return run


def _sketch(points: DataFrame) -> np.ndarray:
    """Sum of all tasks' sketches: a few partial sums of fixed size reach the driver."""

    def summed(it):
        total = np.zeros(1 << CELL_BITS, np.int64)
        for batch in it:
            for x in batch.column("cells"):
                total += np.frombuffer(x.as_buffer(), np.uint32)
        yield pa.RecordBatch.from_arrays([pa.array([np.minimum(total, 2**32 - 1).astype(np.uint32).tobytes()], pa.binary())], names=["cells"])

    parts = points.filter("cells IS NOT NULL").select("cells").repartition(8).mapInArrow(summed, "cells binary").collect()
    return sum((np.frombuffer(r.cells, np.uint32).astype(np.int64) for r in parts), np.zeros(1 << CELL_BITS, np.int64))


def _prefixes(words: int, percent: int, shared):
    def run(it):
        rank, seen = shared.value, set()
        for _, buf, offs in common.batches(it):
            tokens, nodes, sizes = [], [], []
            for h in shingle_sets(buf, offs, words):
                n = len(h)
                if not n or (s := set_hash(h)) in seen:
                    continue
                if len(seen) < 1 << 20:
                    seen.add(s)
                p = n + percent * n // -100 + 1
                key = (rank[(h >> np.uint64(64 - CELL_BITS)).astype(np.int64)] << np.int64(44)) | (h & np.uint64((1 << 44) - 1)).astype(np.int64)
                tokens.append(np.partition(key, p - 1)[:p] if p < n else key)
                nodes.append(s)
                sizes.append(n)
            if nodes:
                k = [len(t) for t in tokens]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tokens)), pa.array(np.repeat(np.array(nodes, np.int64), k)), pa.array(np.repeat(np.array(sizes, np.int32), k))], names=["token", "node", "n"])

    return run


def overlap(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Sums of the smaller counts; as many as one likes where a count is full."""
    low = np.minimum(x, y)
    return low.sum(-1, dtype=np.int64) + (low == FULL).any(-1) * np.int64(1 << 40)


class Boxes:
    """Packed trees, one over each bucket. Rows come bucket by bucket; first: where each starts. In a bucket points are
    ordered by the sides of fixed planes that they lie on, so that neighbours are alike. FAN neighbours share a
    box with their upper corner, their sizes' range and their groups' range, and so on up to one box a bucket."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray, root: np.ndarray, first: np.ndarray):
        count = np.diff(np.append(first, len(points)))
        share = points / np.maximum(sizes, 1)[:, None].astype(np.float32)
        side = (share - share.mean(0)) @ PLANES > 0
        self.order = np.lexsort((sizes, *side.T, np.repeat(np.arange(len(count)), count)))
        points, sizes, root = points[self.order], sizes[self.order], root[self.order]
        self.levels = [(points, sizes, sizes, root, root)]
        self.children: list[np.ndarray] = []
        self.tested = [0]  # pairs bounded at each level, from points up
        while count.max(initial=0) > 1:
            up = -(-count // FAN)
            at = np.repeat(np.cumsum(count) - count, up) + FAN * (np.arange(up.sum()) - np.repeat(np.cumsum(up) - up, up))
            corner, least, most, low, high = self.levels[-1]
            self.levels.append((np.maximum.reduceat(corner, at), np.minimum.reduceat(least, at), np.maximum.reduceat(most, at), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at)))
            self.children.append(np.append(at, len(corner)))
            self.tested.append(0)
            count = up

    def _passing(self, level: int, x: np.ndarray, y: np.ndarray, percent: int) -> tuple[np.ndarray, ...]:
        """Of the pairs (x, y) of a level those that may hold a link between groups, and by how much the bound exceeds the need."""
        corner, least, most, low, high = self.levels[level]
        other = (low[x] != low[y]) | (high[x] != low[x]) | (high[y] != low[y])
        ok = other & (100 * most[x] >= percent * least[y]) & (100 * most[y] >= percent * least[x])
        x, y = x[ok], y[ok]
        spare = np.empty(len(x), np.int64)
        for s in range(0, len(x), CHUNK):
            i, j = x[s : s + CHUNK], y[s : s + CHUNK]
            spare[s : s + CHUNK] = overlap(corner[i], corner[j]) - needed(least[i], least[j], percent)
        self.tested[level] += len(x)
        return x[spare >= 0], y[spare >= 0], spare[spare >= 0]

    def pairs(self, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pairs of rows x < y of one bucket that pass the bound, and by how much."""
        top = len(self.levels) - 1
        x = y = np.arange(len(self.levels[top][0]))
        spare = np.zeros(len(x), np.int64)
        if not top:  # buckets of one point
            return x[:0], y[:0], spare[:0]
        for level in range(top - 1, -1, -1):
            at = self.children[level]
            nx, ny = at[x + 1] - at[x], at[y + 1] - at[y]
            n = nx * ny
            k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            wide = np.repeat(ny, n)
            x, y = np.repeat(at[x], n) + k // wide, np.repeat(at[y], n) + k % wide
            once = x <= y if level else x < y
            x, y, spare = self._passing(level, x[once], y[once], percent)
        x, y = self.order[x], self.order[y]
        return np.minimum(x, y), np.maximum(x, y), spare


def runs_of(size: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Runs [a, b) of buckets whose squared sizes add up to at most that, or a single larger one."""
    total = np.concatenate([[0], np.cumsum(size.astype(np.float64) ** 2)])
    a = 0
    while a < len(size):
        b = max(a + 1, int(np.searchsorted(total, total[a] + most, "right")) - 1)
        yield a, b
        a = b


class Joined:
    """Sets that grow together, by node."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def top(self, x: int) -> int:
        up = self.up
        while (y := up.get(x, x)) != x:
            up[x] = up.get(y, y)
            x = y
        return x

    def join(self, x: int, y: int) -> bool:
        """Whether they were apart."""
        x, y = self.top(x), self.top(y)
        self.up[max(x, y)] = min(x, y)
        return x != y


KEY = ("key", "i", "j")


def whole_buckets(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by KEY, in batches that end where a bucket ends."""
    rest = None
    for batch in it:
        t = pa.Table.from_batches([batch] if rest is None else [rest, batch]).combine_chunks()
        if not t.num_rows:
            continue
        rest = t.to_batches()[0]
        key = [rest.column(c).to_numpy() for c in KEY]
        last = np.flatnonzero(np.logical_or.reduce([k != k[-1] for k in key]))
        if len(last):  # the last bucket may go on in the next batch
            yield rest.slice(0, int(last[-1]) + 1)
            rest = rest.slice(int(last[-1]) + 1)
    if rest is not None and rest.num_rows:
        yield rest


def _starts(rows: pa.RecordBatch) -> np.ndarray:
    key = [rows.column(c).to_numpy() for c in KEY]
    return np.flatnonzero(np.concatenate([[True], np.logical_or.reduce([k[1:] != k[:-1] for k in key])]))


def _survivors(percent: int, forest: bool):
    """Pairs (a, b) of different groups that come out of the trees; with forest only those that join what no pair
    before them has joined, the highest bound first."""

    def search(rows: pa.RecordBatch, joined: Joined, done: set) -> np.ndarray:
        i, j, n, own, node, blk = (rows.column(c).to_numpy() for c in ("i", "j", "n", "root", "node", "blk"))
        points = common.utf8(rows.column("point"))[0].reshape(-1, GROUPS)
        first = _starts(rows)
        size = np.diff(np.append(first, len(node)))
        out = []
        for a, b in runs_of(size, 4 * BLOCK * BLOCK):
            lo, hi = int(first[a]), int(first[a] + size[a:b].sum())
            root = np.array([joined.top(x) for x in own[lo:hi].tolist()], np.int64) if forest else own[lo:hi]
            x, y, spare = Boxes(points[lo:hi], n[lo:hi].astype(np.int64), root, first[a:b] - lo).pairs(percent)
            keep = (i[lo:hi][x] == j[lo:hi][x]) | (blk[lo:hi][x] != blk[lo:hi][y])
            x, y, spare = x[keep] + lo, y[keep] + lo, spare[keep]
            if forest:
                apart = len(np.unique(root)) - 1
                for k in np.lexsort((node[y], node[x], -spare)).tolist():
                    if not apart:
                        break
                    if joined.join(int(own[x[k]]), int(own[y[k]])):
                        out.append((int(node[x[k]]), int(node[y[k]])))
                        apart -= 1
                continue
            for p in np.unique(np.stack([np.minimum(node[x], node[y]), np.maximum(node[x], node[y])], 1), axis=0).tolist():
                if (p := tuple(p)) not in done:
                    out.append(p)
                    if len(done) < 1 << 20:
                        done.add(p)
        return np.array(out, np.int64).reshape(-1, 2)

    def run(it):
        joined, done = Joined(), set()
        for rows in whole_buckets(it):
            p = search(rows, joined, done)
            yield pa.RecordBatch.from_arrays([pa.array(p.min(1)), pa.array(p.max(1))] if len(p) else [pa.array([], pa.int64())] * 2, names=["a", "b"])
            if len(joined.up) > 1 << 20:
                joined = Joined()

    return run


def _counted(words: int, percent: int):
    """Rows node, links: documents of other nodes that a node links with, from one bucket. Rows are those of a bucket
    with the nodes' texts and how many documents each stands for."""

    def run(it):
        for rows in _shingled(it, words):
            first = _starts(rows)
            node, n, many, blk, i, j = (rows.column(c).to_numpy() for c in ("node", "n", "many", "blk", "i", "j"))
            points = common.utf8(rows.column("point"))[0].reshape(-1, GROUPS)
            data, offs = common.utf8(rows.column("shingles"))
            links = np.zeros(len(node), np.int64)
            for lo, hi in zip(first, np.append(first[1:], len(node)), strict=True):
                # All are one group; groups of their own let every pair out.
                x, y, _ = Boxes(points[lo:hi], n[lo:hi].astype(np.int64), np.arange(hi - lo), np.zeros(1, np.int64)).pairs(percent)
                keep = (i[lo] == j[lo]) | (blk[lo:hi][x] != blk[lo:hi][y])
                x, y = x[keep], y[keep]
                held = data[offs[lo] : offs[hi]].view(np.uint64)
                whose = np.repeat(np.arange(hi - lo), np.diff(offs[lo : hi + 1]) // 8)
                _, at, seen = np.unique(held, return_inverse=True, return_counts=True)
                shared = seen[at] > 1  # a shingle of one node is in no intersection
                column = np.cumsum(seen > 1)[at[shared]] - 1
                wide = (int((seen > 1).sum()) + 63) // 64
                bits = np.zeros((hi - lo, max(wide, 1)), np.uint64)
                np.bitwise_or.at(bits.reshape(-1), whose[shared] * bits.shape[1] + column // 64, np.uint64(1) << (column % 64).astype(np.uint64))
                step = max(1, (1 << 20) // bits.shape[1])
                for s in range(0, len(x), step):
                    a, b = x[s : s + step], y[s : s + step]
                    both = np.bitwise_count(bits[a] & bits[b]).sum(1, dtype=np.int64)
                    ok = 100 * both >= percent * (n[lo:hi][a] + n[lo:hi][b] - both)
                    links[lo:hi] += np.bincount(a[ok], many[lo:hi][b[ok]], hi - lo).astype(np.int64) + np.bincount(b[ok], many[lo:hi][a[ok]], hi - lo).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(links)], names=["node", "links"])

    return run


def _shingled(it, words: int) -> Iterator[pa.RecordBatch]:
    """Whole buckets, with each text's shingles in its place."""

    def changed():
        for rows, buf, offs in common.batches(it):
            sets = [h.tobytes() for h in shingle_sets(buf, offs, words)]
            at = rows.schema.get_field_index("text")
            yield rows.remove_column(at).append_column("shingles", pa.array(sets, pa.large_binary()))

    yield from whole_buckets(changed())


def _verifier(words: int, percent: int):
    """Rows a, share, b, text in that order; a row without b holds a's own text and comes first."""

    def run(it):
        whose, mine = None, None
        for rows, buf, offs in common.batches(it):
            a, share, b = (rows.column(c).to_pylist() for c in ("a", "share", "b"))
            links, n_common = [], []
            for k, h in enumerate(shingle_sets(buf, offs, words)):
                if b[k] is None:
                    whose, mine = (a[k], share[k]), h
                elif whose == (a[k], share[k]):
                    both = int((mine[np.minimum(np.searchsorted(mine, h), len(mine) - 1)] == h).sum()) if len(mine) and len(h) else 0
                    if both and 100 * both >= percent * (len(mine) + len(h) - both):
                        links.append((a[k], b[k]))
                        n_common.append(both)
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in links], pa.int64()), pa.array([y for _, y in links], pa.int64()), pa.array(n_common, pa.int64())], names=["a", "b", "n_common"])

    return run


def verified(pairs: DataFrame, texts: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose texts are linked. texts: node, text, a row for each node."""
    order = Window.partitionBy("a").orderBy("b")
    dealt = pairs.select("a", "b").withColumn("share", ((F.row_number().over(order) - 1) / SHARE).cast("int"))
    b = dealt.join(texts.withColumnRenamed("node", "b"), "b").select("a", "share", "b", "text")
    a = dealt.select("a", "share").distinct().join(texts.withColumnRenamed("node", "a"), "a").select("a", "share", F.lit(None).cast("long").alias("b"), "text")
    rows = a.union(b).repartition("a", "share").sortWithinPartitions("a", "share", F.col("b").asc_nulls_first())
    return rows.mapInArrow(_verifier(words, percent), "a long, b long, n_common long")


def dealt(rows: DataFrame, percent: int) -> DataFrame:
    """rows (key, node, n, root ...) with i, j, blk: a bucket (key, i, j) is all rows of a key, or, where these are more than a
    tree holds, those of two blocks. A block is a class of sizes and a part of a hash; linked sizes are of the same
    class or of neighbouring ones."""
    total = F.count("*").alias("total"), F.sum("n").alias("shingles"), F.min("root").alias("low"), F.max("root").alias("high")
    keys = rows.groupBy("key").agg(*total).filter("low != high").withColumn("large", (F.col("total") > BLOCK) | (F.col("shingles") > BLOCK_SHINGLES))
    rows = rows.join(keys.select("key", "large"), "key")
    small = rows.filter("NOT large").withColumns({"i": F.lit(0).cast("long"), "j": F.lit(0).cast("long"), "blk": F.lit(0).cast("long")})
    large = rows.filter("large").withColumn("size", F.floor(F.log("n") / F.log(F.lit(100 / percent)) + 1e-9))
    parts = F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("n") / BLOCK_SHINGLES))
    parts = large.groupBy("key", "size").agg(parts.cast("long").alias("parts"))
    name = lambda part: F.col("size") * (1 << 40) + part
    large = large.join(parts, ["key", "size"]).withColumn("blk", name(F.pmod(F.xxhash64("node"), F.col("parts"))))
    blocks = parts.select("key", "size", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part")).select("key", "size", name(F.col("part")).alias("blk"))
    one, two = (blocks.select("key", F.col("size").alias(f"size_{x}"), F.col("blk").alias(x)) for x in "ij")
    both = one.join(two, "key").filter("i <= j AND size_j - size_i <= 1").select("key", "i", "j")
    sides = both.select("key", F.col("i").alias("blk"), "i", "j").union(both.filter("i < j").select("key", F.col("j").alias("blk"), "i", "j"))
    return small.select(*rows.columns, "i", "j", "blk").union(large.join(sides, ["key", "blk"]).select(*rows.columns, "i", "j", "blk")).drop("large")


def _sorted(rows: DataFrame) -> DataFrame:
    return rows.repartition(*KEY).sortWithinPartitions(*KEY, "n", "node")


def link_counts(nodes: DataFrame, points: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """node, links. nodes: node, root, n, many; points: node, point; texts: node, text."""
    rows = dealt(nodes.select(F.col("root").alias("key"), "node", "n", F.col("node").alias("root"), "many"), percent)
    rows = rows.drop("root").join(points, "node").join(texts, "node").select(*KEY, "blk", "node", "n", "many", "point", "text")
    return _sorted(rows).mapInArrow(_counted(words, percent), "node long, links long").groupBy("node").agg(F.sum("links").alias("links"))


def joined(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, count: bool = False) -> tuple[DataFrame, DataFrame]:
    """Documents (doc_id, fp, root, n_shingles, component_id, and with count n_links: the other documents that each links
    with) and links between different sets (a, b, n_common): enough of them to connect whatever is linked."""
    spark = docs.sparkSession
    common.ship(spark)
    d = common.keyed(docs)
    points, _ = common.stored(d.mapInArrow(_points(words), POINTS), "points")
    cells = _sketch(points)
    rank = cells >> max(0, int(cells.max()).bit_length() - 19)
    shared = spark.sparkContext.broadcast(rank)

    prefix = d.select("text").mapInArrow(_prefixes(words, percent, shared), "token long, node long, n int")
    whole = Window.partitionBy("token")
    once = prefix.withColumn("_prev", F.lag("node").over(whole.orderBy("node"))).filter("_prev IS NULL OR _prev != node")
    met = once.withColumns({"lead": F.min("node").over(whole), "last": F.max("node").over(whole), "size": F.count("*").over(whole), "mark": F.expr("bit_xor(xxhash64(node)) OVER (PARTITION BY token)")}).filter("last != lead")
    met, met_at = common.stored(met.select("token", "node", "n", "lead", "last", "size", "mark"), "met")
    shared.unpersist()
    common.release(spark)
    # Of shingles that the same nodes hold one is enough.
    kept = met.filter("node = lead").groupBy("lead", "last", "size", "mark").agg(F.min("token").alias("token")).select("token")
    met, kept_at = common.stored(met.join(kept, "token").select(F.col("token").alias("key"), "node", "n"), "kept")
    common.drop(spark, met_at)
    common.release(spark)

    held = points.filter("node IS NOT NULL").groupBy("node").agg(F.min(F.struct("fp", "doc_id")).alias("r"), F.min("point").alias("point"), F.min("n").alias("n"), F.count("*").alias("many")).join(met.select("node").distinct(), "node", "left_semi")
    held, held_at = common.stored(held.select("node", "n", "many", "r.doc_id", "r.fp", "point"), "held")
    texts = d.join(held.select("node", "fp", F.coalesce("doc_id", F.lit(-1)).alias("id")), "fp").filter(F.coalesce("doc_id", F.lit(-1)) == F.col("id"))
    texts, texts_at = common.stored(texts.select("node", "text").dropDuplicates(["node"]), "texts")
    common.release(spark)

    root, root_at, links, links_at = held.select("node", F.col("node").alias("root")), None, None, None
    for forest in (True, False):
        rows = dealt(met.join(root, "node", "left").withColumn("root", F.coalesce("root", "node")), percent).join(held.select("node", "point"), "node")
        pairs, pairs_at = common.stored(_sorted(rows).mapInArrow(_survivors(percent, forest), "a long, b long").distinct(), "pairs")
        common.release(spark)
        found = verified(pairs, texts, words, percent)
        links, more_at = common.stored(links.union(found) if links_at else found, "links")
        root, next_at = common.stored(components(links), "root")
        common.drop(spark, pairs_at, *(p for p in (root_at, links_at) if p))
        root_at, links_at = next_at, more_at
        common.release(spark)

    # By node first, so that copies of one text are one row until the last join.
    named = points.filter("n > 0").groupBy("node").agg(F.min("doc_id").alias("least"), F.count("*").alias("many")).join(root, "node", "left").select("node", F.coalesce("root", "node").alias("root"), "least", "many")
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    named = named.select("node", "root", "many").join(least, "root").select("node", "root", "component_id", "many")
    n_links = F.lit(None).cast("long")
    if count:
        counts = link_counts(held.join(root, "node").select("node", "root", "n", "many"), held.select("node", "point"), texts, words, percent)
        named = named.join(counts, "node", "left")
        n_links = F.coalesce("links", F.lit(0)) + F.col("many") - 1
    named, _ = common.stored(named.select("node", "root", "component_id", n_links.alias("n_links")), "named")
    common.drop(spark, kept_at, held_at, texts_at, root_at)
    common.release(spark)
    out = points.filter("node IS NOT NULL").select("doc_id", "fp", "node", "n").join(named, "node", "left")
    columns = ["doc_id", "fp", F.coalesce("root", "node").alias("root"), F.col("n").cast("long").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id")]
    return out.select(*columns, *([F.when(F.col("n") > 0, F.col("n_links")).otherwise(0).alias("n_links")] if count else [])), links


def first_of_each(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """Rows of docs, all columns: of each group of linked ones that with the smallest doc_id (nulls last), and
    all that link with nothing."""
    found, _ = joined(docs, words, percent)
    found, _ = common.stored(found, "groups")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "fp")).alias("x")
    keep = found.filter("n_shingles > 0").groupBy("root").agg(first).select("x.fp", F.lit(True).alias("one"))
    keep = keep.union(found.filter("n_shingles = 0").select("fp", F.lit(False)).distinct())
    d = common.rowed(docs).join(keep, "fp").withColumn("again", F.row_number().over(Window.partitionBy("fp").orderBy("doc_id")))
    return d.filter("again = 1 OR NOT one").select("row.*")


def op4(spark, sf_dir: str) -> DataFrame:
    return joined(common.table(spark, sf_dir, "documents"), count=True)[0].select("doc_id", "n_shingles", "component_id", "n_links")


ORACLE = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + least(5, len(w)) - 1], ' ') AS g FROM d, unnest(range(1, len(w) - least(5, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM common JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 80 * (a.n + b.n - c)),
links AS (SELECT x AS doc_id, count(*) AS k FROM link GROUP BY x),
reach AS (SELECT doc_id, doc_id AS r FROM d UNION SELECT reach.doc_id, link.y FROM reach JOIN link ON reach.r = link.x)
SELECT d.doc_id, CAST(coalesce(max(n.n), 0) AS BIGINT) AS n_shingles, min(r) AS component_id, CAST(coalesce(max(k), 0) AS BIGINT) AS n_links
FROM d JOIN reach USING (doc_id) LEFT JOIN n USING (doc_id) LEFT JOIN links USING (doc_id) GROUP BY d.doc_id
"""
