"""Queries against their SQL, the pipeline against plain Python, models on held-out rows."""


import duckdb
import numpy as np
import pytest

import corpus_pipeline
from weightveil.llm import bpe_tree, decontamination, jaccard_join, quality_votes, recurrent_lm, substring_dedup, telephony

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def sql():
    con = duckdb.connect()
    for t in ("documents", "benchmark", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    return con


@pytest.mark.parametrize("module, query", [(decontamination, "op10"), (substring_dedup, "op7"), (jaccard_join, "op4")])
def test_oracles(spark, sql, module, query):
    got = getattr(module, query)(spark, SMALL)
    want = sql.execute(module.ORACLE)
    names = [c[0] for c in want.description]
    assert sorted(got.columns) == sorted(names)
    assert sorted(map(tuple, got.select(*names).collect())) == sorted(want.fetchall())


def test_votes_hold_out(spark):
    sf = "/root/testdata/sf0.01"
    y = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", "quality")
    out = quality_votes.op5(spark, sf).filter("held_out").join(y, "doc_id").collect()
    assert len(out) > 50 and np.mean([r.predicted == r.quality for r in out]) > 0.95


def test_recurrent_model_beats_word_counts(spark):
    out = recurrent_lm.op8(spark, SMALL).filter("held_out").collect()
    assert sum(r.score for r in out) > sum(r.base_score for r in out)


def test_pipeline(spark):
    """Each stage is judged on what the one before it kept."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    kept = docs
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = {r.doc_id: r.text for r in kept.select("doc_id", "text").collect()}
        kept = stage(spark, kept, SMALL).persist()
        ids = {r.doc_id for r in kept.select("doc_id").collect()}
        if k < 4:
            assert kept.columns == docs.columns
        frame = spark.createDataFrame(list(before.items()), "doc_id long, text string")
        if k == 0:
            labels = spark.read.parquet(f"{SMALL}/labels.parquet")
            assert ids == {r.doc_id for r in quality_votes.scored(frame, labels).collect() if r.predicted}
        elif k == 1:
            assert ids == {r.doc_id for r in jaccard_join.joined(frame)[0].collect() if r.doc_id == r.component_id}
        elif k == 2:
            bench = spark.read.parquet(f"{SMALL}/benchmark.parquet")
            assert ids == {r.doc_id for r in decontamination.scan(frame, bench).collect() if not r.contaminated}
        else:
            assert ids == set(before)
        if k == 4:
            want = {r.doc_id: r.ids_sha256 for r in bpe_tree.encoded(frame).collect()}
            assert {r.doc_id: r.ids_sha256 for r in kept.collect()} == want
    assert corpus_pipeline.run(spark, SMALL).count() == kept.count()


def test_adpcm_blocks_equal_the_step_by_step_decoder():
    blocks = np.random.default_rng(3).integers(0, 256, (7, 60)).astype(np.uint8)
    for block, got in zip(blocks, telephony.decode_adpcm(blocks), strict=True):
        value, index = int.from_bytes(block[:2].tobytes(), "little", signed=True), min(int(block[2]), 88)
        want = [value]
        for byte in block[4:].tolist():
            for code in (byte & 15, byte >> 4):
                step = int(telephony.STEP_SIZES[index])
                delta = (step >> 3) + (step if code & 4 else 0) + (step >> 1 if code & 2 else 0) + (step >> 2 if code & 1 else 0)
                value = max(-32768, min(32767, value - delta if code & 8 else value + delta))
                index = max(0, min(88, index + int(telephony.INDEX_MOVES[code & 7])))
                want.append(value)
        assert want == got.tolist()


def test_recurrent_gradients():
    rng = np.random.default_rng(0)
    size = recurrent_lm.CLASSES * recurrent_lm.MEMBERS
    m = recurrent_lm.Recurrent(rng.integers(1, 50, size), hidden=5)
    m.p = {k: v.astype(np.float64) for k, v in m.p.items()}
    ids, fresh = rng.integers(0, size, (5, 3)), np.ones((4, 1, 3))
    fresh[2, 0, 1] = 0  # a document starts inside a lane

    def loss(grads=None):
        kept = []
        h, _ = m.forward(ids[:4], fresh, np.zeros((5, 3)), kept)
        lp, dh = m.log_probs(h.reshape(5, -1), ids[1:].ravel(), grads, np.ones(12))
        if grads is not None:
            m.backward(ids[:4], fresh, kept, dh.reshape(h.shape), grads)
        return -lp.sum()

    grads = {k: np.zeros_like(v) for k, v in m.p.items()}
    loss(grads)
    for k, v in m.p.items():
        at = np.unravel_index(np.abs(grads[k]).argmax(), v.shape)
        old, e = v[at], 1e-5
        v[at] = old + e
        up = loss()
        v[at] = old - e
        down = loss()
        v[at] = old
        assert abs(grads[k][at] - (up - down) / 2 / e) < 1e-5, k


def test_lanes_score_like_one_token_at_a_time():
    """Documents of all lengths, some longer than a window and a part, against plain steps; and sums of probabilities."""
    rng = np.random.default_rng(1)
    n = recurrent_lm.CLASSES * recurrent_lm.MEMBERS
    m = recurrent_lm.Recurrent(np.arange(1, n + 1))
    docs = [np.append(rng.integers(1, n, k), 0) for k in (0, 1, 5, 40, 2500, 3, 700, 0, 90)]
    first = np.concatenate([[0], np.cumsum([len(d) for d in docs])])
    m.train(np.concatenate(docs), first, rate=0.05)
    got = m.score(np.concatenate(docs), first)
    p, k = {a: b.astype(float) for a, b in m.p.items()}, m.hidden
    for d, have in zip(docs, got, strict=True):
        h, last, want = np.zeros(k), 0, 0.0
        for t in d:
            g, x = p["u"] @ h, p["x"][:, last]
            z, r = np.split(1 / (1 + np.exp(-(x + g)[: 2 * k])), 2)
            new = np.tanh(x[2 * k :] + r * g[2 * k :])
            h, last = z * h + (1 - z) * new, t
            c, j = divmod(int(t), recurrent_lm.MEMBERS)
            s, o = p["wc"] @ h + p["bc"][:, 0], p["wo"][c] @ h + p["bo"][c, :, 0]
            want += s[c] - np.log(np.exp(s).sum()) + o[j] - np.log(np.exp(o).sum())
        assert abs(want - have) < 1e-4 * max(1, abs(want))
    h = np.full((m.hidden, n), 0.3, np.float32)
    assert abs(np.exp(m.log_probs(h, np.arange(n))[0]).sum() - 1) < 1e-4


def test_recurrent_model_learns_from_all_training_documents(spark):
    """Two languages of fixed word order; one of them has no text in the common start, and both are learnt."""
    say = lambda lang, k: " ".join(f"{lang}{(k * 7 + j) % 40}" for j in range(300 + k % 97))
    made = spark.createDataFrame([(2 * k + side, say(lang, k)) for k in range(600) for side, lang in enumerate("ab")], "doc_id long, text string")
    made = made.filter(f"doc_id % 2 = 0 OR pmod(xxhash64(text), {recurrent_lm.START}) != 0")
    out = recurrent_lm.scored(made).filter("held_out").collect()
    for side in (0, 1):
        mine = [r for r in out if r.doc_id % 2 == side]
        assert len(mine) > 10 and sum(r.score for r in mine) > 0.8 * sum(r.base_score for r in mine)
