"""Byte-level BPE as a monoid: texts with their token ids form elements, and joining two elements
encodes anew only a window about their border.

A text is halved until a part is a leaf of at most LEAF_CHARS characters, leaves are encoded outright, and halves are joined up
the tree. The border window reaches, in growing steps, back to the last place of the left text and on to
the first place of the right one where a pre-token starts in any context (vocabulary.CUT); what lies
outside it keeps its ids. A part without such a place waits unencoded, as it is inside any window at its border: so one
word or one run of blanks of any length is encoded once, and the result is that of encoding the text
at once. Decoding maps ids to bytes and concatenates up the same tree.

Defined cases: null and empty texts have no ids; runs of a million blanks, letters or signs are encoded like any other text;
equal rows give equal rows; other columns are ignored."""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame

from . import common, vocabulary

LEAF_CHARS = 512
#: A text and its ids; None where no pre-token surely starts inside it.
Element = tuple[str, list[int] | None]


def join(enc, a: Element, b: Element) -> Element:
    (left, ids_l), (right, ids_r) = a, b
    if not left or not right:
        return b if not left else a
    i, j = vocabulary.last_cut(left), vocabulary.first_cut(right, 0)
    if not i and j == len(right) and not vocabulary.CUT.match(left[-1] + right[0], 1):
        return left + right, None
    tail, head = left[i:], right[:j]
    keep = ids_l[: len(ids_l) - len(vocabulary.ids_of(enc, tail))] if i else []
    rest = ids_r[len(vocabulary.ids_of(enc, head)) :] if j < len(right) else []
    return left + right, keep + vocabulary.ids_of(enc, tail + head) + rest


def encode(enc, text: str, leaf: int = LEAF_CHARS) -> list[int]:
    def part(lo: int, hi: int) -> Element:
        if hi - lo <= leaf:
            own = text[lo:hi]
            return own, vocabulary.ids_of(enc, own) if vocabulary.first_cut(own, 0) < len(own) else None
        mid = (lo + hi) // 2
        return join(enc, part(lo, mid), part(mid, hi))

    ids = part(0, len(text))[1]
    return vocabulary.ids_of(enc, text) if ids is None else ids


def decode(enc, ids: list[int], leaf: int = LEAF_CHARS) -> bytes:
    if len(ids) <= leaf:
        return enc.decode_bytes(ids)
    mid = len(ids) // 2
    return decode(enc, ids[:mid], leaf) + decode(enc, ids[mid:], leaf)


def encoded(docs: DataFrame, path: str | None = None, leaf: int = LEAF_CHARS, with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for each row, and ids (array of int) if asked for."""
    common.ship(docs.sparkSession)
    path = path or vocabulary.default_path()

    def run(it):
        enc = vocabulary.encoding(path)
        names = [str(i) for i in range(enc.max_token_value + 1)]
        for batch in it:
            for a in range(0, batch.num_rows, 512):
                rows = batch.slice(a, 512)
                got, digest, back = [], [], []
                for text in rows.column("text").to_pylist():
                    ids = encode(enc, text or "", leaf)
                    got.append(ids if with_ids else len(ids))
                    digest.append(hashlib.sha256(" ".join([names[i] for i in ids]).encode()).hexdigest())
                    back.append(hashlib.sha256(decode(enc, ids, leaf)).hexdigest())
                cols = [rows.column("doc_id"), pa.array([len(x) for x in got] if with_ids else got, pa.int64()), pa.array(digest, pa.string()), pa.array(back, pa.string())]
                names_ = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if with_ids:
                    cols, names_ = [*cols, pa.array(got, pa.list_(pa.int32()))], [*names_, "ids"]
                yield pa.RecordBatch.from_arrays(cols, names=names_)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return common.keyed(docs).select("doc_id", "text").mapInArrow(run, schema)


def op9(spark, sf_dir: str) -> DataFrame:
    return encoded(common.table(spark, sf_dir, "documents"), with_ids=False)
