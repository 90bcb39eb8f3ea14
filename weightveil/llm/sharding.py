"""Sharding down a weighted hash tree: region, then rack, then shard.

Every child of a node draws -ln(u) / weight for a key, u hashed from the key and the child's name, and the
smallest draw wins; so a child gets its weight's share, and a changed weight moves keys only into or
out of the child that changed. Inside a subtree whose weights stay, nothing moves.

The law kept here is `key`: a row's shard follows from its doc_id and the tree. with_one_more() adds a shard as a region of
its own, so all keys that move go to it.

Defined cases: null texts have no bytes; null doc_ids are one key; equal doc_ids share a shard; equal rows get different
slots; shards without rows don't appear; other columns are ignored."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

SHARDS, PER_RACK, PER_REGION = 40, 4, 8
#: Each shard's rows are numbered in so many parts at once.
PARTS = 64
RUN = 1 << 12


@dataclass(frozen=True)
class Tree:
    """Regions of racks of (shard, weight)."""

    regions: tuple[tuple[tuple[tuple[int, float], ...], ...], ...]

    @staticmethod
    def even(shards: int, per_rack: int = PER_RACK, per_region: int = PER_REGION) -> Tree:
        racks = [tuple((s, 1.0) for s in range(a, min(a + per_rack, shards))) for a in range(0, shards, per_rack)]
        wide = max(1, per_region // per_rack)
        return Tree(tuple(tuple(racks[a : a + wide]) for a in range(0, len(racks), wide)))

    def with_one_more(self, weight: float = 1.0) -> Tree:
        return Tree((*self.regions, (((1 + max((s for s, _ in self.leaves()), default=-1), weight),),)))

    def reweighted(self, shard: int, weight: float) -> Tree:
        return Tree(tuple(tuple(tuple((s, weight if s == shard else w) for s, w in rack) for rack in region) for region in self.regions))

    def leaves(self) -> list[tuple[int, float]]:
        return [leaf for region in self.regions for rack in region for leaf in rack]


def _weight(node) -> float:
    return float(node[1]) if isinstance(node[0], int) else sum(map(_weight, node))


def _smallest(key: Column, names: list[Column], weights: list[Column]) -> Column:
    """Index of the child with the smallest draw; weight 0 never wins against another."""
    draws = []
    for i, (name, w) in enumerate(zip(names, weights, strict=True)):
        u = (F.shiftrightunsigned(F.xxhash64(key, name), 11).cast("double") + 0.5) / F.lit(float(1 << 53))
        draws.append(F.struct(F.when(w > 0, -F.ln(u) / w).otherwise(F.lit(float("inf"))).alias("d"), F.lit(i).alias("i")))
    return (F.least(*draws) if len(draws) > 1 else draws[0])["i"]


def place(df: DataFrame, key: Column, tree: Tree, name: str) -> DataFrame:
    """df with a column of that name: the shard of each row's key."""
    wide = max(map(len, tree.regions))
    deep = max(len(rack) for region in tree.regions for rack in region)
    lits = lambda xs: F.array(*map(F.lit, xs))
    region = _smallest(key, [F.lit(f"region {i}") for i in range(len(tree.regions))], [F.lit(_weight(r)) for r in tree.regions])
    df = df.withColumn("_region", region)
    rack_w = [F.element_at(lits([_weight(r[k]) if k < len(r) else 0.0 for r in tree.regions]), F.col("_region") + 1) for k in range(wide)]
    df = df.withColumn("_rack", _smallest(key, [F.concat_ws(" ", F.lit("rack"), "_region", F.lit(k)) for k in range(wide)], rack_w))
    cell = F.col("_region") * wide + F.col("_rack") + 1
    grid = [r[k] if k < len(r) else () for r in tree.regions for k in range(wide)]
    shard_w = [F.element_at(lits([float(rack[s][1]) if s < len(rack) else 0.0 for rack in grid]), cell) for s in range(deep)]
    df = df.withColumn("_shard", _smallest(key, [F.concat_ws(" ", F.lit("shard"), "_region", "_rack", F.lit(s)) for s in range(deep)], shard_w))
    number = F.element_at(lits([rack[s][0] if s < len(rack) else -1 for rack in grid for s in range(deep)]), (cell - 1) * deep + F.col("_shard") + 1)
    return df.withColumn(name, number).drop("_region", "_rack", "_shard")


def sharded(docs: DataFrame, tree: Tree | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for each row."""
    tree = tree or Tree.even(SHARDS)
    text = F.coalesce("text", F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    rows = rows.groupBy("doc_id", "size", "text_crc32").count()
    key = F.coalesce(F.col("doc_id"), F.lit(-(1 << 62)))
    rows = place(place(rows, key, tree, "shard"), key, tree.with_one_more(), "grown_shard")
    rows = rows.withColumn("part", F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), F.lit(PARTS)).cast("int"))
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = rows.groupBy("shard", "part").agg(F.sum("count").alias("n")).select("shard", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("shard", "part").orderBy("doc_id", "size", "text_crc32").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("at", F.coalesce(F.sum("count").over(inside), F.lit(0)))
    rows = rows.join(F.broadcast(parts), ["shard", "part"])  # shards * PARTS rows at most
    # Slots of a row that is repeated often, RUN at a time, so that no array grows with the repetitions' number.
    start = F.col("base") + F.col("at")
    rows = rows.select("*", (start + F.col("count")).alias("end"), F.explode(F.sequence(start, start + F.col("count") - 1, F.lit(RUN).cast("long"))).alias("low"))
    slot = F.explode(F.sequence(F.col("low"), F.least(F.col("low") + RUN, F.col("end")) - 1))
    return rows.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", slot.alias("slot"), "grown_shard")


def op3(spark, sf_dir: str) -> DataFrame:
    return sharded(common.table(spark, sf_dir, "documents"))
