"""Token counts that follow edits: each document keeps a segment tree over runs of pre-tokens.

A leaf holds a run of characters that starts where a pre-token starts in any context (vocabulary.CUT)
and its token count; inner nodes hold sums of characters and tokens. An edit finds its leaves by descent, takes
in a neighbour while a border beside the change isn't such a place any more, encodes that region alone
and updates the sums above it.

Defined cases: null and empty texts have no tokens; edits outside a text are clamped to it; null edits are
none; edits apply in order, each to the text that the last one left; other columns are ignored."""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, vocabulary

SEGMENT = 1024
#: A leaf longer than this many segments is split, which lays the leaves out anew.
SPLIT = 8


class Counted:
    """A text, its leaves, and sums over them in one array: node k has children 2k and 2k+1."""

    def __init__(self, enc, text: str, segment: int = SEGMENT, leaves: tuple[list[int], list[int]] | None = None):
        self.enc, self.segment, self.encoded = enc, segment, 0
        if leaves:
            chars, tokens = leaves
            at, parts = 0, []
            for n in chars:
                parts.append(text[at : at + n])
                at += n
        else:
            parts = self._cut(text)
            tokens = [self._count(p) for p in parts]
        self._lay(parts, tokens)

    def _cut(self, text: str) -> list[str]:
        out, at = [], 0
        while at < len(text):
            end = vocabulary.first_cut(text, at + self.segment)
            out.append(text[at:end])
            at = end
        return out

    def _count(self, part: str) -> int:
        self.encoded += len(part)
        return len(vocabulary.ids_of(self.enc, part))

    def _lay(self, parts: list[str], tokens: list[int]) -> None:
        self.size = 1 << max(0, len(parts) - 1).bit_length()
        pad = self.size - len(parts)
        self.parts = parts + [""] * pad
        self.tokens = [0] * self.size + list(tokens) + [0] * pad
        self.chars = [0] * self.size + [len(p) for p in self.parts]
        for k in range(self.size - 1, 0, -1):
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]

    def _set(self, leaf: int, part: str, tokens: int) -> None:
        self.parts[leaf] = part
        k = leaf + self.size
        self.tokens[k], self.chars[k] = tokens, len(part)
        while k > 1:
            k //= 2
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]

    def _leaf(self, at: int) -> tuple[int, int]:
        """The leaf that holds character `at` (the last one that holds any, at the end), and where it starts."""
        k, start = 1, 0
        at = max(0, min(at, self.chars[1] - 1))
        while k < self.size:
            k *= 2
            if at - start >= self.chars[k]:
                start += self.chars[k]
                k += 1
        return k - self.size, start

    def _beside(self, leaf: int, step: int) -> int | None:
        """The next leaf in that direction with any characters."""
        leaf += step
        while 0 <= leaf < self.size:
            if self.parts[leaf]:
                return leaf
            leaf += step
        return None

    @property
    def n_tokens(self) -> int:
        return self.tokens[1]

    def text(self) -> str:
        return "".join(self.parts)

    def leaves(self) -> tuple[list[int], list[int]]:
        held = [k for k in range(self.size) if self.parts[k]]
        return [self.chars[k + self.size] for k in held], [self.tokens[k + self.size] for k in held]

    def edit(self, at: int, remove: int, insert: str) -> None:
        at = max(0, min(at, self.chars[1]))
        end = min(at + max(0, remove), self.chars[1])
        if end == at and not insert:
            return
        lo, start = self._leaf(at)
        hi, _ = self._leaf(max(at, end - 1))
        region = "".join(self.parts[lo : hi + 1])
        region = region[: at - start] + insert + region[end - start :]
        safe = lambda a, b: a and b and vocabulary.CUT.match(a[-1] + b[0], 1)
        while (k := self._beside(lo, -1)) is not None and not safe(self.parts[k], region):
            region, lo = self.parts[k] + region, k
        while (k := self._beside(hi, 1)) is not None and not safe(region, self.parts[k]):
            region, hi = region + self.parts[k], k
        for k in range(lo + 1, hi + 1):
            if self.parts[k]:
                self._set(k, "", 0)
        if len(region) <= SPLIT * self.segment:
            self._set(lo, region, self._count(region))
            return
        new = self._cut(region)
        kept = [(k, p) for k, p in enumerate(self.parts) if p and not lo <= k <= hi]
        before, after = [(p, self.tokens[k + self.size]) for k, p in kept if k < lo], [(p, self.tokens[k + self.size]) for k, p in kept if k > hi]
        both = before + [(p, self._count(p)) for p in new] + after
        self._lay([p for p, _ in both], [n for _, n in both])


OUT = "doc_id long, n_tokens long, edited_tokens long, edited_chars long, first_encoded_chars long, again_encoded_chars long, edited_sha256 string, leaf_chars array<int>, leaf_tokens array<int>"


def recounted(docs: DataFrame, path: str | None = None, segment: int = SEGMENT) -> DataFrame:
    """One row per row of docs, whose columns are doc_id, text, edits (array of struct<at, remove, insert>)
    and, where an earlier run kept the trees, leaf_chars and leaf_tokens; then no text is encoded in full."""
    common.ship(docs.sparkSession)
    path = path or vocabulary.default_path()
    wanted = [F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), "edits", *(["leaf_chars", "leaf_tokens"] if "leaf_chars" in docs.columns else [])]
    names = [c.split(" ")[0] for c in OUT.split(", ")]

    def run(it):
        enc = vocabulary.encoding(path)
        for batch in it:
            for a in range(0, batch.num_rows, 512):
                rows = batch.slice(a, 512)
                held = zip(rows.column("leaf_chars").to_pylist(), rows.column("leaf_tokens").to_pylist(), strict=True) if "leaf_chars" in rows.schema.names else [(None, None)] * rows.num_rows
                out = []
                for text, edits, (chars, tokens) in zip(rows.column("text").to_pylist(), rows.column("edits").to_pylist(), held, strict=True):
                    tree = Counted(enc, text, segment, (chars, tokens) if chars is not None and tokens is not None else None)
                    n, first = tree.n_tokens, tree.encoded
                    for e in edits or ():
                        if e is not None:
                            tree.edit(e["at"] or 0, e["remove"] or 0, e["insert"] or "")
                    out.append((n, tree.n_tokens, tree.chars[1], first, tree.encoded - first, hashlib.sha256(tree.text().encode()).hexdigest(), *tree.leaves()))
                kinds = [pa.int64()] * 5 + [pa.string(), pa.list_(pa.int32()), pa.list_(pa.int32())]
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), *(pa.array(x, k) for x, k in zip(zip(*out, strict=True), kinds, strict=True))], names=names)

    return docs.select(*wanted).mapInArrow(run, OUT)


def scripted(docs: DataFrame) -> DataFrame:
    """docs with an edit script drawn from each row's id and length: a replaced span, an inserted
    phrase and a removed span, at places that the hash gives."""
    n = F.char_length(F.coalesce("text", F.lit("")))
    place = lambda k: F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("long"), F.lit(-1)), F.lit(k)), F.greatest(n, F.lit(1))).cast("int")
    one = lambda at, remove, insert: F.struct(at.alias("at"), F.lit(remove).cast("int").alias("remove"), F.lit(insert).alias("insert"))
    kept = [c for c in ("leaf_chars", "leaf_tokens") if c in docs.columns]
    return docs.select("doc_id", "text", *kept, F.array(one(place(1), 7, "it's 2024"), one(place(2), 0, " a phrase, put in"), one(place(3), 40, "")).alias("edits"))


def built(docs: DataFrame, path: str | None = None, segment: int = SEGMENT) -> DataFrame:
    """doc_id, text, leaf_chars, leaf_tokens: each row's tree, for recounted() in later runs."""
    common.ship(docs.sparkSession)
    path = path or vocabulary.default_path()

    def run(it):
        enc = vocabulary.encoding(path)
        for batch in it:
            for a in range(0, batch.num_rows, 512):
                rows = batch.slice(a, 512)
                chars, tokens = zip(*(Counted(enc, text, segment).leaves() for text in rows.column("text").to_pylist()), strict=True)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("text"), pa.array(chars, pa.list_(pa.int32())), pa.array(tokens, pa.list_(pa.int32()))], names=["doc_id", "text", "leaf_chars", "leaf_tokens"])

    return common.keyed(docs).select("doc_id", "text").mapInArrow(run, "doc_id long, text string, leaf_chars array<int>, leaf_tokens array<int>")


def op6(spark, sf_dir: str) -> DataFrame:
    """Trees are built once and stored; edits are counted from what is stored."""
    kept, _ = common.stored(built(common.table(spark, sf_dir, "documents")), "trees")
    return recounted(scripted(kept)).drop("leaf_chars", "leaf_tokens")
