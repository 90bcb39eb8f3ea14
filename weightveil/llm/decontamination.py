"""Benchmark decontamination: windows of normalised benchmark words against every window of every document.

The windows' hashes go to the executors as one sorted table when the benchmark is small enough
(MAX_BENCHMARK_BYTES, checked); a larger one is joined instead. Either way a hit counts only
when the words themselves agree.

Defined cases: a null or wordless document has no hit; a null or wordless item has no window; rows that
repeat an item_id count as one item; null item_ids are named "null"; other columns are ignored."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .wordspans import ALNUM, LOWER, Words, signed

WINDOW = 10
#: Above this a benchmark is joined, not broadcast.
MAX_BENCHMARK_BYTES = 32 << 20
REPORT = "n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"


def _named(items: DataFrame) -> DataFrame:
    return items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item"), F.coalesce("text", F.lit("")).alias("text"))


def item_windows(texts: list[str], window: int = WINDOW) -> list[tuple[int, int, int, bytes]]:
    """(text index, words, hash, the words) of each window of each text."""
    data = [t.encode() for t in texts]
    offs = np.concatenate([[0], np.cumsum([len(d) for d in data])]).astype(np.int64)
    w = Words(np.frombuffer(b"".join(data), np.uint8), offs, ALNUM, LOWER)
    out = []
    for k, (first, n) in enumerate(zip(w.first, w.counts(), strict=False)):
        size = min(window, int(n))
        if size:
            at = np.arange(first, first + n - size + 1)
            out += [(k, size, int(h), w.bytes_of(i, size)) for i, h in zip(at, w.runs(at, size), strict=True)]
    return out


class Index:
    """Windows by length: sorted hashes, and for each the words and items that have it."""

    def __init__(self, items: list[tuple[str, str]], window: int = WINDOW):
        by: dict[int, dict[int, dict[bytes, set[str]]]] = {}
        for k, size, h, words in item_windows([t for _, t in items], window):
            by.setdefault(size, {}).setdefault(h, {}).setdefault(words, set()).add(items[k][0])
        self.by = {size: (np.array(sorted(d), np.uint64), d) for size, d in by.items()}
        self.maybe = {size: self._bitmap(keys) for size, (keys, _) in self.by.items()}

    @staticmethod
    def _bitmap(keys: np.ndarray) -> np.ndarray:
        seen = np.zeros(1 << 18, bool)
        seen[(keys >> np.uint64(46)).astype(np.int64)] = True
        return seen

    def hits(self, w: Words):
        """(word index, words, items) of each verified window."""
        for size, (keys, known) in self.by.items():
            at = w.window_starts(size)
            h = w.runs(at, size)
            near = self.maybe[size][(h >> np.uint64(46)).astype(np.int64)]
            at, h = at[near], h[near]
            found = keys[np.minimum(np.searchsorted(keys, h), len(keys) - 1)] == h
            for i, key in zip(at[found].tolist(), h[found].tolist(), strict=True):
                if items := known[key].get(w.bytes_of(i, size)):
                    yield i, size, items


def _report(w: Words, hits) -> tuple[np.ndarray, list]:
    """Mask of hit words; columns of REPORT."""
    mask, found = np.zeros(len(w) + 1, np.int64), {}
    for i, size, items in hits:
        mask[i] += 1
        mask[i + size] -= 1
        found.setdefault(int(np.searchsorted(w.first, i, "right")) - 1, set()).update(items)
    mask = np.cumsum(mask)[:-1] > 0
    total = np.concatenate([[0], np.cumsum(mask)])
    n_hit = total[w.first[1:]] - total[w.first[:-1]]
    digest = [hashlib.sha256(",".join(sorted(found.get(k, ()))).encode()).hexdigest() for k in range(len(n_hit))]
    return mask, [w.counts(), n_hit, [len(found.get(k, ())) for k in range(len(n_hit))], digest, n_hit > 0]


def cut(w: Words, offs: np.ndarray, mask: np.ndarray) -> list[str]:
    """Texts without the bytes of their hit words and what separates two of them."""
    out = []
    for k, (a, b) in enumerate(zip(w.first[:-1], w.first[1:], strict=True)):
        data, at, parts = w.buf, int(offs[k]), []
        for i in np.flatnonzero(mask[a:b]) + a:
            if w.start[i] > at and not (i > a and mask[i - 1]):
                parts.append(data[at : w.start[i]].tobytes())
            at = int(w.end[i])
        out.append(b"".join([*parts, data[at : offs[k + 1]].tobytes()]).decode("utf-8", "replace"))
    return out


def _scanner(shared, with_text: bool):
    def run(it):
        index = shared.value
        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs, ALNUM, LOWER)
            mask, cols = _report(w, index.hits(w))
            out = [rows.column("doc_id"), *([rows.column("fp")] if "fp" in rows.schema.names else []), *map(pa.array, cols)]
            yield pa.RecordBatch.from_arrays([*out, *([pa.array(cut(w, offs, mask))] if with_text else [])], names=[f"c{i}" for i in range(len(out) + with_text)])

    return run


def scan(docs: DataFrame, items: DataFrame, window: int = WINDOW, with_text: bool = False, max_bytes: int = MAX_BENCHMARK_BYTES) -> DataFrame:
    """doc_id, fp and REPORT for each row; with_text adds clean_text, the text with hit spans removed."""
    spark = docs.sparkSession
    common.ship(spark)
    size = _named(items).agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if size > max_bytes:
        return _joined(docs, items, window, with_text)
    shared = spark.sparkContext.broadcast(Index([(r.item, r.text) for r in _named(items).collect()], window))
    schema = f"doc_id long, fp long, {REPORT}" + ", clean_text string" * with_text
    return _run(common.keyed(docs), _scanner(shared, with_text), schema)


def _run(df: DataFrame, fn, schema: str) -> DataFrame:
    def named(it):
        names = [c.strip().split(" ")[0] for c in schema.split(",")]
        for b in fn(it):
            yield b.rename_columns(names)

    return df.mapInArrow(named, schema)


def _joined(docs: DataFrame, items: DataFrame, window: int, with_text: bool) -> DataFrame:
    """For benchmarks of any size: windows of both sides meet by length and hash, and what meets goes
    back to its document, where the words are compared."""
    named = _named(items)

    def of_items(it):
        for b in it:
            names, texts = b.column("item").to_pylist(), b.column("text").to_pylist()
            got = item_windows(texts, window)
            yield pa.RecordBatch.from_arrays([pa.array([names[k] for k, *_ in got], pa.string()), pa.array([n for _, n, *_ in got], pa.int32()), pa.array(signed(np.array([h for *_, h, _ in got], np.uint64)), pa.int64()), pa.array([x for *_, x in got], pa.binary())], names=["item", "size", "hash", "words"])

    known = named.mapInArrow(of_items, "item string, size int, hash long, words binary").distinct()
    sizes = [r[0] for r in known.select("size").distinct().collect()]  # at most `window` of them

    def of_docs(it):
        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs, ALNUM, LOWER)
            text = w.text_of()
            for size in sizes:
                at = w.window_starts(size)
                h, first = np.unique(np.stack([text[at], signed(w.runs(at, size))]), axis=1, return_index=True) if len(at) else (np.zeros((2, 0), np.int64), np.zeros(0, np.int64))
                at, k = at[first], pa.array(h[0])
                yield pa.RecordBatch.from_arrays([rows.column("doc_id").take(k), rows.column("fp").take(k), pa.array(np.full(len(at), size, np.int32)), pa.array(h[1])], names=["doc_id", "fp", "size", "hash"])

    d = common.keyed(docs)
    met = d.mapInArrow(of_docs, "doc_id long, fp long, size int, hash long").join(known, ["size", "hash"]).groupBy("doc_id", "fp").agg(F.collect_set(F.struct("item", "words")).alias("found"))
    pairs = d.join(met, (d.doc_id.eqNullSafe(met.doc_id)) & (d.fp == met.fp), "left").select(d.doc_id, d.fp, "text", "found")
    schema = f"doc_id long, fp long, {REPORT}" + ", clean_text string" * with_text

    def check(it):
        for rows, buf, offs in common.batches(it):
            for k, found in enumerate(rows.column("found").to_pylist()):
                one, o = buf[offs[k] : offs[k + 1]], offs[k : k + 2] - offs[k]
                index = Index([], window)
                by: dict = {}
                for x in found or ():
                    words = bytes(x["words"])
                    n = words.count(b" ") + 1
                    h = int(Words(np.frombuffer(words, np.uint8), np.array([0, len(words)])).runs(np.array([0]), n)[0])
                    by.setdefault(n, {}).setdefault(h, {}).setdefault(words, set()).add(x["item"])
                index.by = {n: (np.array(sorted(v), np.uint64), v) for n, v in by.items()}
                index.maybe = {n: Index._bitmap(keys) for n, (keys, _) in index.by.items()}
                w = Words(one, o, ALNUM, LOWER)
                mask, cols = _report(w, index.hits(w))
                out = [rows.column("doc_id").slice(k, 1), rows.column("fp").slice(k, 1), *map(pa.array, cols), *([pa.array(cut(w, o, mask))] if with_text else [])]
                yield pa.RecordBatch.from_arrays(out, names=[f"c{i}" for i in range(len(out))])

    return _run(pairs, check, schema)


def op10(spark, sf_dir: str) -> DataFrame:
    report = scan(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
    return report.drop("fp")


def drop_contaminated(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """Rows of docs, all columns, that hold no benchmark window."""
    return common.without(docs, scan(docs, items, window).filter("contaminated"))


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS win
       FROM b, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
lens AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, lens.n, i, array_to_string(w[i : i + lens.n - 1], ' ') AS win
       FROM d, lens, unnest(range(1, len(w) - lens.n + 2)) AS t(i)),
hit AS (SELECT dw.doc_id, dw.i, dw.n, bw.item_id FROM dw JOIN bw ON dw.n = bw.n AND dw.win = bw.win),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT DISTINCT doc_id, i, n FROM hit), unnest(range(i, i + n)) AS t(p) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(id, ',' ORDER BY id) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""
