"""Document log-likelihood under a gated recurrent language model.

The model predicts the words of a closed vocabulary, an end mark and marks of other words, with a softmax factored
into classes. A word outside the vocabulary is of the mark that its ending gives; it costs that mark and then its
share of the mark's corpus counts, so the probabilities of all words, one unseen word of each mark included, sum to one.
It is trained in numpy by back-propagation through windows of WINDOW tokens; documents run side by side in lanes, and the state is
carried from window to window and cleared where a document starts. Scoring carries it through the whole document.

Every training text teaches, equal texts once. Texts whose hash is divisible by START give the common start; from
it the others teach. Both times each shard of about SHARD_BYTES of text, dealt by the text's hash, takes its own steps, and the shards'
parameters are averaged, weighted by tokens; so the number of shards, not the work of one, grows with the input.

Corpus counts cover every token of every training document, and the vocabulary is the most frequent words of all. The HEAD most
frequent words' counts are broadcast; any other word is at most one token in HEAD, and meets its count in a join, one row
for each document and word.

Training documents are those whose crc32(doc_id) mod 10 is not 0 (null ids: all). Defined cases: null, empty and
wordless texts are one end mark; without any training document N and V are 0 and the model knows marks only;
equal rows score equally; other columns are ignored."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .wordspans import LOWER, NON_SPACE, Words, signed

HEAD = 1 << 16
CLASSES, MEMBERS, HIDDEN = 24, 24, 12
WINDOW, RATE = 16, 0.01
#: Documents run side by side in at most LANES lanes of LANE_TOKENS tokens or more, in scoring SCORE_TOKENS.
LANES, LANE_TOKENS, SCORE_TOKENS = 1024, 4096, 512
#: A longer document teaches in parts of so many tokens; scoring never cuts one.
PIECE = 2048
#: Tokens whose softmax is taken at once.
CHUNK = 2048
#: One text in START gives the common start, in EPOCHS passes; the rate of the others' one pass.
START, EPOCHS, NEXT_RATE = 32, 3, 0.005
#: Text of a shard, and tokens that are dealt to lanes together.
SHARD_BYTES, LANED_TOKENS = 1 << 25, 1 << 22
#: Words that a task counts before it hands them on.
TALLY = 1 << 19
END, MARK_BITS = 0, 7
MARKS = 1 << MARK_BITS
ID_BITS = 28


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 10 == 0, F.lit(False))


class Recurrent:
    """One gated layer, laid out with tokens along the last axis. Parameters: x (input columns), u (state to
    gates), wc, bc (class scores), wo, bo (scores within each class). An id's class is id // MEMBERS."""

    def __init__(self, counts: np.ndarray, hidden: int = HIDDEN, seed: int = 11):
        rng = np.random.default_rng(seed)
        n = CLASSES * MEMBERS
        p = np.full(n, 1e-9)
        p[: len(counts)] = counts + 0.1
        p = p / p.sum()
        by = p.reshape(CLASSES, MEMBERS)
        small = lambda *s: (rng.standard_normal(s) * 0.1).astype(np.float32)
        self.hidden = hidden
        self.p = {
            "x": small(3 * hidden, n), "u": small(3 * hidden, hidden), "wc": small(CLASSES, hidden), "bc": np.log(by.sum(1)).astype(np.float32)[:, None],
            "wo": small(CLASSES, MEMBERS, hidden), "bo": np.log(by / by.sum(1, keepdims=True)).astype(np.float32)[:, :, None],
        }

    def forward(self, ids: np.ndarray, fresh: np.ndarray, h: np.ndarray, keep: list | None = None) -> tuple[np.ndarray, np.ndarray]:
        """States (hidden, steps, lanes) after the inputs ids (steps, lanes), and the last of them. Where fresh (0 or 1) is
        0 a lane starts a document with no state. keep takes what backward() needs."""
        k, steps, u = self.hidden, len(ids), self.p["u"]
        x = np.empty((steps, 3 * k, ids.shape[1]), h.dtype)
        for s in range(steps):
            self.p["x"].take(ids[s], axis=1, out=x[s], mode="clip")
        out = np.empty((k, *ids.shape), h.dtype)
        for s in range(steps):
            h = h * fresh[s]
            g = u @ h
            zr = x[s, : 2 * k]
            zr += g[: 2 * k]
            zr *= 0.5
            np.tanh(zr, out=zr)  # a logistic function is half of it plus a half
            zr += 1
            zr *= 0.5
            z, gn, n = zr[:k], g[2 * k :], x[s, 2 * k :]
            n += zr[k:] * gn
            np.tanh(n, out=n)
            if keep is not None:
                keep.append((h, z, zr[k:], n, gn))
            h = h - n
            h *= z
            h += n
            out[:, s] = h
        return out, h

    def log_probs(self, h: np.ndarray, ids: np.ndarray, grads: dict | None = None, weight: np.ndarray | None = None):
        """Natural log-probabilities of ids after the states h (hidden, tokens); with grads, adds the gradients of
        their negative weighted sum to it and returns the states' gradient too. No exponent overflows: see bound()."""
        p, cls = self.p, (ids // MEMBERS).astype(np.uint8)
        order = np.argsort(cls, kind="stable")
        cls = cls.take(order)
        bounds = np.searchsorted(cls, np.arange(CLASSES + 1))
        h, member = h.take(order, axis=1, mode="clip"), (ids % MEMBERS).take(order)
        at = np.arange(len(ids))
        lp, w = np.empty(len(ids), h.dtype), weight.take(order) if grads is not None else None
        dh = np.empty_like(h) if grads is not None else None
        for a in range(0, len(ids), CHUNK):
            part = slice(a, a + CHUNK)
            e = p["wc"] @ h[:, part]
            e += p["bc"]
            mine = cls[part].astype(np.int64) * e.shape[1] + at[: e.shape[1]]
            lp[part] = e.ravel().take(mine)
            np.exp(e, out=e)
            total = e.sum(0)
            lp[part] -= np.log(total)
            if grads is not None:
                e *= w[part] / total
                e.ravel()[mine] -= w[part]
                grads["wc"] += e @ h[:, part].T
                grads["bc"] += e.sum(1, keepdims=True)
                np.matmul(p["wc"].T, e, out=dh[:, part])
        for c in range(CLASSES):
            for a in range(bounds[c], bounds[c + 1], CHUNK):
                part = slice(a, min(a + CHUNK, bounds[c + 1]))
                e = p["wo"][c] @ h[:, part]
                e += p["bo"][c]
                mine = member[part] * e.shape[1] + at[: e.shape[1]]
                lp[part] += e.ravel().take(mine)
                np.exp(e, out=e)
                total = e.sum(0)
                lp[part] -= np.log(total)
                if grads is not None:
                    e *= w[part] / total
                    e.ravel()[mine] -= w[part]
                    grads["wo"][c] += e @ h[:, part].T
                    grads["bo"][c] += e.sum(1, keepdims=True)
                    dh[:, part] += p["wo"][c].T @ e
        back = np.empty_like(order)
        back[order] = at
        return lp.take(back), dh.take(back, axis=1, mode="clip") if dh is not None else None

    def bound(self) -> None:
        """Keep scores, of states within one, far from where exponents overflow."""
        for k in ("wc", "wo"):
            np.clip(self.p[k], -48 / self.hidden, 48 / self.hidden, out=self.p[k])
        for k in ("bc", "bo"):
            np.clip(self.p[k], -30, 20, out=self.p[k])

    def backward(self, ids: np.ndarray, fresh: np.ndarray, kept: list, own: np.ndarray, grads: dict) -> None:
        """own (hidden, steps, lanes): gradient of each step's new state from its own outputs."""
        k, u = self.hidden, self.p["u"]
        dx = np.empty((3 * k, *ids.shape), own.dtype)
        dh = np.zeros_like(own[:, 0])
        dg = np.empty_like(dx[:, 0])
        for s in range(len(ids) - 1, -1, -1):
            h, z, r, n, gn = kept[s]
            dh += own[:, s]
            through = dh * z
            dn, dz, dr = dg[2 * k :], dg[:k], dg[k : 2 * k]
            np.subtract(dh, through, out=dn)
            dn *= 1 - n * n
            np.subtract(h, n, out=dz)
            dz *= through
            dz *= 1 - z
            dx[2 * k :, s] = dn
            dn *= r  # now of what the state sends
            np.multiply(dn, gn, out=dr)
            dr *= 1 - r
            dx[: 2 * k, s] = dg[: 2 * k]
            grads["u"] += dg @ h.T
            dh = u.T @ dg
            dh += through
            dh *= fresh[s]
        flat = ids.ravel()
        for row, g in zip(dx.reshape(3 * k, -1), grads["x"], strict=True):
            g += np.bincount(flat, row, len(g))

    def copy(self) -> Recurrent:
        other = object.__new__(Recurrent)
        other.hidden, other.p = self.hidden, {k: v.copy() for k, v in self.p.items()}
        return other

    def packed(self) -> np.ndarray:
        return np.concatenate([self.p[k].ravel() for k in sorted(self.p)]).astype(np.float64)

    def unpack(self, flat: np.ndarray) -> None:
        at = 0
        for k in sorted(self.p):
            size = self.p[k].size
            self.p[k] = flat[at : at + size].reshape(self.p[k].shape).astype(np.float32)
            at += size

    def train(self, ids: np.ndarray, first: np.ndarray, epochs: int = 1, rate: float = RATE, moments: dict | None = None) -> list[float]:
        """Adam over windows of all lanes; returns the mean loss of each epoch. ids: all tokens, each document's end mark
        included; first: where each starts (one more than documents). Longer ones start anew every PIECE tokens.
        moments carries Adam's state from call to call."""
        parts = np.maximum(1, -(-np.diff(first) // PIECE))
        first = np.append(np.repeat(first[:-1], parts) + PIECE * (np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)), first[-1])
        moments = {} if moments is None else moments
        mean, square = (moments.setdefault(m, {k: np.zeros_like(v) for k, v in self.p.items()}) for m in ("mean", "square"))
        t, losses = moments.get("t", 0), []
        for _ in range(epochs):
            loss, h = 0.0, None
            for inputs, targets, fresh, real, _ in windows(ids, first):
                h = np.zeros((self.hidden, inputs.shape[1]), np.float32) if h is None else h[:, : inputs.shape[1]]
                kept: list = []
                states, h = self.forward(inputs, fresh, h, kept)
                grads = {n: np.zeros_like(v) for n, v in self.p.items()}
                n = max(1, int(real.sum()))
                weight = real.ravel().astype(np.float32) / n
                lp, dh = self.log_probs(states.reshape(self.hidden, -1), targets.ravel(), grads, weight)
                self.backward(inputs, fresh, kept, dh.reshape(states.shape), grads)
                loss, t = loss - float(lp @ weight) * n, t + 1
                step = rate / (1 - 0.9**t)
                for k, g in grads.items():
                    mean[k] += 0.1 * (g - mean[k])
                    square[k] += 0.001 * (g * g - square[k])
                    self.p[k] -= step * mean[k] / (np.sqrt(square[k] / (1 - 0.999**t)) + 1e-8)
                self.bound()
            losses.append(loss / max(len(ids), 1))
        moments["t"] = t
        return losses

    def score(self, ids: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Natural log-likelihood of each document."""
        out, h = np.zeros(len(first) - 1), None
        for inputs, targets, fresh, real, whose in windows(ids, first, True):
            h = np.zeros((self.hidden, inputs.shape[1]), np.float32) if h is None else h[:, : inputs.shape[1]]
            states, h = self.forward(inputs, fresh, h)
            lp, _ = self.log_probs(states.reshape(self.hidden, -1), targets.ravel())
            out += np.bincount(whose[real], lp[real.ravel()], len(out))
        return out


def windows(ids: np.ndarray, first: np.ndarray, whole: bool = False) -> Iterator[tuple[np.ndarray, ...]]:
    """Documents dealt to lanes, WINDOW tokens of all lanes at a time (whole: more where few lanes are left): inputs, targets, fresh (0 where a document
    starts), real (False behind a lane's end) and the document of each, all (steps, lanes). Lanes come
    longest first, so those that have ended are the last and are left out."""
    size = np.diff(first)
    lanes = int(np.clip(len(ids) // (SCORE_TOKENS if whole else LANE_TOKENS), min(8, len(size)), LANES))
    queue, dealt = [(0, k) for k in range(lanes)], [[] for _ in range(lanes)]
    for d in np.argsort(-size, kind="stable").tolist():  # each to the lane that holds least
        held, k = heapq.heappop(queue)
        dealt[k].append(d)
        heapq.heappush(queue, (held + int(size[d]), k))
    lengths = np.array([0] * lanes)
    for held, k in queue:
        lengths[k] = held
    order = np.argsort(-lengths, kind="stable")
    lengths = lengths[order]
    ends = len(ids)
    place = np.concatenate([np.arange(first[d], first[d + 1]) for k in order for d in dealt[k]] or [np.zeros(0, np.int64)])
    lane = np.cumsum(lengths) - lengths
    whose = np.append(np.repeat(np.arange(len(size)), size), 0)
    opens = np.zeros(ends + 1, bool)
    opens[first[:-1][size > 0]] = True
    padded = np.append(ids, END)
    a, end = 0, int(lengths.max(initial=0))
    while a < end:
        n = int(np.searchsorted(-lengths, -a, "left"))
        t = np.arange(a, min(a + (WINDOW * lanes // n if whole else WINDOW), end))[:, None]
        a += len(t)
        real = t < lengths[:n]
        spot = np.where(real, place[np.minimum(lane[:n] + t, ends - 1)], ends)
        fresh = opens[spot]
        inputs = np.where(fresh | ~real, END, padded[spot - 1])
        yield inputs, padded[spot], (~fresh).astype(np.float32)[:, None, :], real, whose[spot]


def _endings() -> np.ndarray:
    """The mark, from 1, of each pair of a word's last bytes, folded."""
    last, before = np.meshgrid(LOWER.astype(np.int64), LOWER.astype(np.int64), indexing="ij")
    return (1 + (((last * 257 + before) * 0x9E3779B1) >> 15) % (MARKS - 2)).astype(np.uint64).ravel()


ENDINGS = _endings()


def marked(w: Words) -> np.ndarray:
    """Hashes of words with their marks in the last MARK_BITS bits. A word of one byte counts it twice."""
    ending = w.buf[w.end - 1].astype(np.uint16) << np.uint16(8) | w.buf[np.maximum(w.end - 2, w.start)]
    return (w.hash & ~np.uint64(MARKS - 1)) | ENDINGS[ending]


class Lexicon:
    """Hashes of the head words, sorted; ids: the model's id of each (its mark where it is outside the vocabulary); counts.
    Where the hashes with the same first bits start is kept, which is how they are looked up."""

    BITS = 18

    def __init__(self, words: np.ndarray, counts: np.ndarray):
        """words: hashes with marks, the most frequent first."""
        order = np.argsort(words)
        self.hashes, self.counts = np.append(words[order], np.uint64(0)), counts[order]
        known = CLASSES * MEMBERS - MARKS
        self.ids = (words[order] & np.uint64(MARKS - 1)).astype(np.int32)
        self.ids[np.searchsorted(words[order], words[:known])] = np.arange(MARKS, MARKS + len(words[:known]))
        first = np.bincount((words >> np.uint64(64 - self.BITS)).astype(np.int64), minlength=1 << self.BITS)
        self.most, self.start = int(first.max(initial=0)), (np.cumsum(first) - first).astype(np.int32)

    def lookup(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Index among the head words (-1: none) and the model's id of each."""
        own = (h & np.uint64(MARKS - 1)).astype(np.int32)
        at, spot = np.full(len(h), -1, np.int32), self.start[h >> np.uint64(64 - self.BITS)]
        for _ in range(self.most):
            np.copyto(at, spot, where=self.hashes[spot] == h)
            spot = np.minimum(spot + 1, len(self.counts))
        return at, np.where(at >= 0, self.ids[at], own) if len(self.ids) else own

    def tokens(self, w: Words, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The model's ids of all texts, an end mark behind each, and where each starts (one more than texts)."""
        ids = np.full(len(w) + len(w.counts()), END, np.int32)
        ids[np.arange(len(w)) + w.text_of()] = own
        return ids, w.first + np.arange(len(w.first))


def _tallies(it):
    """Rows word, n: counts of all words, summed while they are few enough to hold."""
    words, counts, held = [], [], 0

    def summed():
        w, at = np.unique(np.concatenate([*words, np.zeros(0, np.uint64)]), return_inverse=True)
        return w, np.bincount(at, np.concatenate([*counts, np.zeros(0, np.int64)]), len(w)).astype(np.int64)

    def batch(w, n):
        return pa.RecordBatch.from_arrays([pa.array(signed(w)), pa.array(n)], names=["word", "n"])

    for _, buf, offs in common.batches(it):
        w, n = np.unique(marked(Words(buf, offs, NON_SPACE, LOWER)), return_counts=True)
        words.append(w)
        counts.append(n)
        held += len(w)
        if held > TALLY:
            w, n = summed()
            words, counts, held = [w], [n], len(w)
            if held > TALLY // 2:
                yield batch(w, n)
                words, counts, held = [], [], 0
    yield batch(*summed())


def frequent(tallies: DataFrame, most: int) -> DataFrame:
    """The most frequent words, at most `most` rows. Words are ranked by steps of their count and then by their hash; the driver sees the
    sizes of steps and of hash ranges, never a list of every task's words."""
    step = F.floor(F.log2("n") * 64).cast("int")
    part = F.shiftrightunsigned("word", 52).cast("int")

    def cut(sizes: list, room: int) -> tuple[int | None, int]:
        """The first step that does not fit, and the room before it."""
        for r in sizes:
            if r["count"] > room:
                return r.at, room
            room -= r["count"]
        return None, room

    last, room = cut(tallies.groupBy(step.alias("at")).count().orderBy(F.desc("at")).collect(), most)
    if last is None:
        return tallies
    end, _ = cut(tallies.filter(step == last).groupBy(part.alias("at")).count().orderBy("at").collect(), room)
    return tallies.filter((step > last) | ((step == last) & (part < end)))


def _once(it):
    """Rows h, text without those whose h this task has seen, as far as it can remember."""
    seen = set()
    for batch in it:
        new = []
        for h in batch.column("h").to_pylist():
            new.append(h not in seen)
            if len(seen) < 1 << 18:
                seen.add(h)
        yield batch.filter(pa.array(new, pa.bool_()))


PARTS = "part int, tokens long, params binary"


def _learner(shared, epochs: int, rate: float):
    """One row of a shard's parameters times its tokens. Rows h, text come sorted by h; equal ones teach once."""

    def run(it):
        lexicon, model = shared.value
        model = model.copy()  # the broadcast one serves other tasks of this process
        last, held, tokens, moments = None, [], 0, {}

        def teach():
            size = np.concatenate([np.diff(first) for _, first in held])
            model.train(np.concatenate([ids for ids, _ in held]), np.concatenate([[0], np.cumsum(size)]), epochs, rate, moments)

        for batch in it:
            if not batch.num_rows:
                continue
            h = batch.column("h").to_numpy()
            new = np.concatenate([[last is None or h[0] != last], h[1:] != h[:-1]])
            last = h[-1]
            for _, buf, offs in common.batches([batch.filter(pa.array(new))]):
                w = Words(buf, offs, NON_SPACE, LOWER)
                held.append(lexicon.tokens(w, lexicon.lookup(marked(w))[1]))
                tokens += len(held[-1][0])
                if sum(len(ids) for ids, _ in held) > LANED_TOKENS:
                    teach()
                    held = []
        if held:
            teach()
        if tokens:
            part = TaskContext.get().partitionId()
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([tokens], pa.int64()), pa.array([(model.packed() * tokens).tobytes()], pa.binary())], names=["part", "tokens", "params"])

    return run


def _summed(it):
    part, tokens, params = None, 0, 0.0
    for batch in it:
        for p, t, x in zip(*(batch.column(c) for c in ("part", "tokens", "params")), strict=True):
            part = p.as_py() if part is None else part
            tokens, params = tokens + t.as_py(), params + np.frombuffer(x.as_buffer())
    if tokens:
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([tokens], pa.int64()), pa.array([params.tobytes()], pa.binary())], names=["part", "tokens", "params"])


def learnt(texts: DataFrame, lexicon: Lexicon, model: Recurrent, n_bytes: int, epochs: int, rate: float) -> Recurrent:
    """The model after all texts (h, text), each h once."""
    spark = texts.sparkSession
    shards = max(1, -(-n_bytes // SHARD_BYTES))
    shared = spark.sparkContext.broadcast((lexicon, model))
    dealt = texts.mapInArrow(_once, "h long, text string").repartition(shards, "h").sortWithinPartitions("h")
    parts, path = common.stored(dealt.mapInArrow(_learner(shared, epochs, rate), PARTS), "model")
    shared.unpersist()
    common.release(spark)
    rows = parts.repartition(8, "part").sortWithinPartitions("part").mapInArrow(_summed, PARTS).collect()  # 8 at most
    common.drop(spark, path)
    out = model.copy()
    if rows:
        rows.sort(key=lambda r: r.part)
        out.unpack(sum(np.frombuffer(r.params) for r in rows) / sum(r.tokens for r in rows))
    return out


def _counter(shared):
    """Rows word, fp, tag: a document's count of a word outside the head. tag: count and ID_BITS of the doc_id."""

    def run(it):
        lexicon = shared.value
        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs, NON_SPACE, LOWER)
            hashes = marked(w)
            rare = np.flatnonzero(lexicon.lookup(hashes)[0] < 0)
            h, d = hashes[rare], w.text_of()[rare]
            order = np.lexsort((h, d))
            h, d = h[order], d[order]
            new = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (d[1:] != d[:-1])])) if len(h) else np.zeros(0, np.int64)
            n = np.diff(np.append(new, len(h)))
            h, d = h[new], d[new]
            bits = rows.column("doc_id").fill_null(0).to_numpy(zero_copy_only=False)[d] & ((1 << ID_BITS) - 1)
            yield pa.RecordBatch.from_arrays([pa.array(signed(h)), rows.column("fp").take(pa.array(d)), pa.array((n << ID_BITS) | bits)], names=["word", "fp", "tag"])

    return run


SCORED = "doc_id long, fp long, n_words long, head_log double, head_known long, model_log double, other_log double"


def _scorer(shared):
    """other_log: what the words outside the vocabulary cost beyond their marks, but for counts of words outside the head."""

    def run(it):
        lexicon, model, log_outside = shared.value
        log_count = np.log10(lexicon.counts + 0.1)
        names = [c.split(" ")[0] for c in SCORED.split(", ")]
        held, ids, size = [], [], 0

        def done():
            first = np.concatenate([[0], np.cumsum(np.concatenate([f for _, f in ids]))])
            log, at = model.score(np.concatenate([x for x, _ in ids]), first) / np.log(10), 0
            for cols in held:
                n = len(cols[0])
                yield pa.RecordBatch.from_arrays([*cols[:5], pa.array(log[at : at + n]), cols[5]], names=names)
                at += n

        for rows, buf, offs in common.batches(it):
            w = Words(buf, offs, NON_SPACE, LOWER)
            at, own = lexicon.lookup(marked(w))
            n, text = w.counts(), w.text_of()
            in_head, other = at >= 0, own < MARKS
            value = np.where(in_head, log_count[at], 0.0) if len(log_count) else np.zeros(len(at))
            sums = lambda x, k=len(n), t=text: np.bincount(t, x, k).astype(np.float64)
            extra = sums(np.where(other, value - log_outside[np.where(other, own, 0)], 0.0))
            keys = (pa.concat_arrays([rows.column(c)]) for c in ("doc_id", "fp"))
            held.append((*keys, pa.array(n), pa.array(sums(value)), pa.array(sums(in_head).astype(np.int64)), pa.array(extra)))
            tokens, first = lexicon.tokens(w, own)
            ids.append((tokens, np.diff(first)))
            size += len(tokens)
            if size > LANED_TOKENS:
                yield from done()
                held, ids, size = [], [], 0
        if held:
            yield from done()

    return run


def scored(docs: DataFrame, epochs: int = EPOCHS) -> DataFrame:
    """doc_id, fp, held_out, n_tokens, n_known, train_tokens, base_score, score for each row."""
    spark = docs.sparkSession
    common.ship(spark)
    bits = F.coalesce(F.col("doc_id"), F.lit(0)).bitwiseAND(F.lit((1 << ID_BITS) - 1)).cast("long").alias("bits")
    d = common.keyed(docs).withColumn("train", ~held_out())
    texts = d.filter("train").select(F.xxhash64("text").alias("h"), "text")
    sizes = d.filter("train").agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("bytes")).first()
    ends = sizes.n
    tallies, tallies_at = common.stored(texts.select("text").mapInArrow(_tallies, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")), "tallies")
    common.release(spark)
    # Of each mark, the tokens and the different words outside the vocabulary.
    tokens, types = np.zeros(MARKS, np.int64), np.zeros(MARKS, np.int64)
    for r in tallies.groupBy(F.col("word").bitwiseAND(F.lit(MARKS - 1)).alias("mark")).agg(F.sum("n").alias("n"), F.count("*").alias("types")).collect():
        tokens[r.mark], types[r.mark] = r.n, r.types
    n_all, n_types = int(tokens.sum()) + ends, int(types.sum()) + (ends > 0)
    top = sorted(frequent(tallies, HEAD).collect(), key=lambda r: (-r.n, r.word))
    lexicon = Lexicon(np.array([r.word for r in top], np.int64).view(np.uint64), np.array([r.n for r in top], np.int64))
    known = lexicon.ids >= MARKS
    marks = (lexicon.hashes[:-1] & np.uint64(MARKS - 1)).astype(np.int64)[known]
    np.subtract.at(tokens, marks, lexicon.counts[known])
    np.subtract.at(types, marks, 1)
    tokens[END] = ends
    model = Recurrent(np.concatenate([tokens, [r.n for r in top[: CLASSES * MEMBERS - MARKS]]]))
    first = F.pmod("h", F.lit(START)) == 0
    model = learnt(texts.filter(first), lexicon, model, sizes.bytes // START, epochs, RATE)
    model = learnt(texts.filter(~first), lexicon, model, sizes.bytes, 1, NEXT_RATE)

    shared = spark.sparkContext.broadcast((lexicon, model, np.log10(tokens + 0.1 * (types + 1))))
    words = d.select("doc_id", "fp", "text").mapInArrow(_counter(spark.sparkContext.broadcast(lexicon)), "word long, fp long, tag long")
    n, c = F.shiftright("tag", ID_BITS), F.coalesce("n", F.lit(0))
    tail = words.join(tallies, "word", "left").groupBy("fp", F.col("tag").bitwiseAND(F.lit((1 << ID_BITS) - 1)).alias("bits"))
    tail, _ = common.stored(tail.agg(F.sum(n * F.log10(c + 0.1)).alias("tail_log"), F.sum(F.when(c > 0, n).otherwise(0)).alias("tail_known")), "words")
    common.drop(spark, tallies_at)
    common.release(spark)

    out = d.select("doc_id", "fp", "text").mapInArrow(_scorer(shared), SCORED).withColumn("bits", bits)
    # Equal rows' counts are summed over all of them; each has its share.
    again = d.select("fp", bits).groupBy("fp", "bits").agg(F.count("*").alias("copies"))
    tail = tail.join(again, ["fp", "bits"]).select("fp", "bits", (F.col("tail_log") / F.col("copies")).alias("tail_log"), (F.col("tail_known") / F.col("copies")).cast("long").alias("tail_known"))
    out = out.join(tail, ["fp", "bits"], "left").fillna(0, ["tail_log", "tail_known"])
    tokens_ = F.col("n_words") + 1
    base = F.col("head_log") + F.col("tail_log") + F.lit(float(np.log10(ends + 0.1))) - tokens_ * F.lit(float(np.log10(n_all + 0.1 * (n_types + 1))))
    score = F.col("model_log") + F.col("other_log") + F.col("tail_log")
    return out.select("doc_id", "fp", held_out().alias("held_out"), tokens_.alias("n_tokens"), (F.col("head_known") + F.col("tail_known") + int(ends > 0)).alias("n_known"), F.lit(int(n_all)).cast("long").alias("train_tokens"), base.alias("base_score"), score.alias("score"))


def op8(spark, sf_dir: str) -> DataFrame:
    return scored(common.table(spark, sf_dir, "documents")).drop("fp")
