"""Repeated passages: words that lie in a window of `length` words whose sequence starts somewhere else too.

Anchors are hashes of ANCHOR words at positions whose index modulo PERIOD is in COVER. COVER is a difference
cover: for any two positions there is a shift below PERIOD that takes both into it, so two equal windows of
ANCHOR + PERIOD - 1 words or more share an anchor at the same place inside them. Only a quarter of all positions
is shuffled. Anchors found more than once extend to the full windows around them, and these are
counted exactly, by two independent hashes.

Each task first counts within a slice of its texts. What repeats there is known to repeat and is sent
on once, so a passage that a third of all rows hold costs one row a slice, not one a document.

Defined cases: null texts have no words; texts shorter than a window keep all words; rows equal in all columns
repeat each other; null doc_ids are a value of their own; other columns are ignored."""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .wordspans import Words, signed

LENGTH = 35
# A perfect difference set modulo 21.
PERIOD = 21
COVER = (0, 1, 4, 14, 16)
#: A place holds a position and, where the owner is a hash of the text, this many bits of a second one.
KEY_BITS = 28


def _found(keys: list[np.ndarray], owner: np.ndarray, place: np.ndarray, all_known: np.ndarray | None = None) -> pa.RecordBatch:
    """Rows key.., owner, tag (place and count). Count 1: an occurrence, alone in its slice. Count 2: the key was
    seen more than once (without a place). Count 0: an occurrence known to repeat; its key only spreads it.
    all_known: occurrences in texts that have copies; they repeat, and nobody has to be told where."""
    n = len(place)
    if not n:
        return _rows([np.zeros(0, np.uint64)] * len(keys), np.zeros(0, np.int64), np.zeros(0, np.int64))
    told = np.ones(n, bool) if all_known is None else ~all_known
    order = np.lexsort(keys[::-1])
    differs = np.zeros(n, bool)
    for k in keys:
        k = k[order]
        differs[1:] |= k[1:] != k[:-1]
    differs[0] = True
    group = np.cumsum(differs) - 1
    many = ((np.bincount(group) > 1) | (np.bincount(group, ~told[order]) > 0))[group]
    lead, known, alone = order[differs & many], order[many], order[~many]
    known = known[told[known]]
    spread = owner[known].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + place[known].astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
    none = np.zeros(len(lead), np.int64)
    return _rows([np.concatenate([k[alone], k[lead], spread]) for k in keys], np.concatenate([owner[alone], none, owner[known]]), np.concatenate([place[alone] << 2 | 1, none + 2, place[known] << 2]))


def _rows(keys: list[np.ndarray], owner: np.ndarray, tags: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*(pa.array(signed(k)) for k in keys), pa.array(owner), pa.array(tags)], names=[*[f"k{i}" for i in range(len(keys))], "owner", "tag"])


def _repeated(rows: DataFrame, keys: list[str]) -> DataFrame:
    """owner, place of the occurrences that repeat."""
    count = F.col("tag").bitwiseAND(F.lit(3))
    seen = rows.withColumn("n", F.sum(count).over(Window.partitionBy(*keys)))
    return seen.filter((count == 0) | ((count == 1) & (F.col("n") > 1))).select("owner", F.shiftright("tag", 2).alias("place"))


def _anchors(length: int, period: int, cover: tuple[int, ...]):
    size, member = length - period + 1, np.isin(np.arange(period), cover)

    def run(it):
        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs)
            owner, bits = rows.column("owner").to_numpy(), rows.column("bits").to_numpy()
            counts, text = w.counts(), w.text_of()
            pos = np.arange(len(w)) - w.first[:-1][text]
            at = np.flatnonzero(member[pos % period] & (pos + size <= counts[text]) & (counts[text] >= length))
            yield _found([w.runs(at, size)], owner[text[at]], pos[at] << KEY_BITS | bits[text[at]])

    return run


def _windows(length: int, period: int):
    def run(it):
        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs, twice=True)
            row, copies = rows.column("row").to_numpy(), rows.column("copies").to_numpy()
            edge = np.zeros(len(w) + 1, np.int64)
            places = rows.column("places")
            text = np.repeat(np.arange(rows.num_rows), np.diff(places.offsets.to_numpy()))
            at = places.flatten().to_numpy() + w.first[:-1][text]
            low = np.maximum(at - (period - 1), w.first[:-1][text])
            high = np.maximum(np.minimum(at, w.first[1:][text] - length) + 1, low)
            np.add.at(edge, low, 1)
            np.add.at(edge, high, -1)
            at = np.flatnonzero(np.cumsum(edge)[:-1] > 0)
            text = w.text_of()[at]
            yield _found([w.runs(at, length), w.runs(at, length, True)], row[text], at - w.first[:-1][text], copies[text] > 1)

    return run


def _digest(words: list[bytes]) -> str:
    return hashlib.sha256(b" ".join(words)).hexdigest()


def _whole(it):
    for batch in it:
        words = [t.encode().split() for t in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "fp", "owner", "bits")), pa.array(list(map(len, words)), pa.int64()), pa.array(list(map(_digest, words)), pa.string())], names=["doc_id", "fp", "owner", "bits", "n_words", "whole_sha256"])


def _cutter(length: int, with_text: bool):
    def run(it):
        for batch in it:
            removed, digest, texts = [], [], []
            for text, copies, places in zip(batch.column("text").to_pylist(), batch.column("copies").to_pylist(), batch.column("places"), strict=True):
                words = text.encode().split()
                if copies > 1:
                    kept = []
                else:
                    edge = np.zeros(len(words) + 1, np.int64)
                    at = places.values.to_numpy()
                    np.add.at(edge, at, 1)
                    np.add.at(edge, at + length, -1)
                    kept = list(compress(words, (np.cumsum(edge)[:-1] == 0).tolist()))
                removed.append(len(words) - len(kept))
                digest.append(_digest(kept))
                texts.append(b" ".join(kept).decode())
            cols = [batch.column("owner"), batch.column("bits"), pa.array(removed, pa.int64()), pa.array(digest, pa.string())]
            yield pa.RecordBatch.from_arrays([*cols, *([pa.array(texts, pa.string())] if with_text else [])], names=["owner", "bits", "n_removed", "cut_sha256", *["kept_text"] * with_text])

    return run


def removed(docs: DataFrame, length: int = LENGTH, period: int = PERIOD, cover: tuple[int, ...] = COVER, with_text: bool = False) -> DataFrame:
    """doc_id, fp, n_words, n_removed, kept_sha256 for each row; with_text adds kept_text, null where all is kept."""
    spark = docs.sparkSession
    common.ship(spark)
    # (owner, bits) stands for a text: rows with the same one have the same result.
    d = common.keyed(docs).withColumns({"owner": F.xxhash64("text"), "bits": F.xxhash64(F.lit(length), "text").bitwiseAND(F.lit((1 << KEY_BITS) - 1))})
    anchors = d.select("text", "owner", "bits").mapInArrow(_anchors(length, period, cover), "k0 long, owner long, tag long")
    near = _repeated(anchors, ["k0"]).groupBy("owner", F.col("place").bitwiseAND(F.lit((1 << KEY_BITS) - 1)).alias("bits")).agg(F.collect_set(F.shiftright("place", KEY_BITS).cast("int")).alias("places"))
    near, near_at = common.stored(near, "anchors")
    common.release(spark)
    # One row stands for all that have its text, however many; only such rows' texts are shuffled.
    one = d.groupBy("owner", "bits").agg(F.count("*").alias("copies"), F.min(F.struct("fp", F.coalesce("doc_id", F.lit(-1)).alias("id"))).alias("x"))
    one = near.join(one, ["owner", "bits"]).select("x.fp", "x.id", "places", "copies")
    held = d.join(one, "fp").filter(F.coalesce("doc_id", F.lit(-1)) == F.col("id")).select("owner", "bits", "text", "places", "copies", "fp").dropDuplicates(["fp"]).drop("fp")
    held, _ = common.stored(held.withColumn("row", F.monotonically_increasing_id()), "held")  # written, so it stays
    common.drop(spark, near_at)
    common.release(spark)
    windows = held.select("text", "row", "places", "copies").mapInArrow(_windows(length, period), "k0 long, k1 long, owner long, tag long")
    found = _repeated(windows, ["k0", "k1"]).groupBy(F.col("owner").alias("row")).agg(F.collect_list(F.col("place").cast("int")).alias("places"))
    cut = held.drop("places").join(found, "row", "left").filter("copies > 1 OR places IS NOT NULL")
    cut = cut.select("owner", "bits", "text", "copies", "places").mapInArrow(_cutter(length, with_text), "owner long, bits long, n_removed long, cut_sha256 string" + ", kept_text string" * with_text)
    whole = d.mapInArrow(_whole, "doc_id long, fp long, owner long, bits long, n_words long, whole_sha256 string")
    out = ["doc_id", "fp", "n_words", F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"), F.coalesce("cut_sha256", "whole_sha256").alias("kept_sha256")]
    return whole.join(cut, ["owner", "bits"], "left").select(*out, *["kept_text"] * with_text)


def op7(spark, sf_dir: str) -> DataFrame:
    return removed(common.table(spark, sf_dir, "documents")).drop("fp")


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i : i + 34], ' ') AS s FROM d, unnest(range(1, len(w) - 33)) AS t(i) WHERE len(w) >= 35),
rep AS (SELECT doc_id, i FROM win WHERE s IN (SELECT s FROM win GROUP BY s HAVING count(*) > 1)),
gone AS (SELECT DISTINCT doc_id, p FROM rep, unnest(range(i, i + 35)) AS t(p)),
g AS (SELECT doc_id, count(*) AS n_removed, list(p) AS ps FROM gone GROUP BY doc_id),
k AS (SELECT d.doc_id, len(w) AS n_words, coalesce(n_removed, 0) AS n_removed,
      array_to_string(list_transform(list_filter(range(1, len(w) + 1), lambda p: NOT list_contains(coalesce(ps, []), p)), lambda p: w[p]), ' ') AS kept
      FROM d LEFT JOIN g USING (doc_id))
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(n_removed AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM k
"""
