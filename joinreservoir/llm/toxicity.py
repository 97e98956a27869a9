"""Toxicity by a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word's input is its own (hashed) embedding and the mean embedding of its character n-grams (hashed too). The
network reads windows of SPAN words from both sides, pools its states by attention and gives a logit. All windows
of a text are scored, one from each word that has SPAN words from it on (a shorter text is one window); the text's
score is the highest. Learning fits the soft maximum over windows LEARN_STEP words apart, and the text's last, to
the text's label, on a bounded sample of labelled rows.

A null, empty or wordless text is scored by the network's bias. Without labelled rows of both kinds nothing can be
learned and all scores are 0. Rows that repeat are scored each; a null doc_id is scored and never learned from.
Inputs are texts alone; columns beyond doc_id, text and doc_id, toxic are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, mix, portions, remainder, ship, slices
from .licenses import KEEP

SPAN, LEARN_STEP = 16, 12
#: Window starts that are read at once.
BLOCK = 4096
#: Bounds of the training sample: labelled rows of either kind by smallest hash, and the longest text of the sample.
SAMPLE_TOXIC, SAMPLE_CLEAN, SAMPLE_CHARS = 1_500, 3_000, 6_000
STEPS, BATCH, RATE, SOFT = 320, 48, 0.01, 3.0
BUCKETS, HIDDEN, WORD_DIM, CHAR_DIM, ATTENTION = 1 << 14, 8, 8, 8, 8


class Features:
    """Texts as windows of vocabulary numbers, LEARN_STEP apart; the vocabulary as a word bucket and n-gram buckets of each word."""

    def __init__(self, texts: list[str | None]):
        w = Words([(t or "").lower() for t in texts], KEEP)
        _, at, self.words = np.unique(w.hash, return_index=True, return_inverse=True)
        self.bucket = (w.hash[at] & np.uint64(BUCKETS - 1)).astype(np.int64)
        size = w.end[at] - w.start[at]
        # the bytes of each distinct word between two marks
        ends = np.cumsum(size + 2)
        flat = np.full(int(ends[-1]) if len(ends) else 0, 1, np.uint64)
        first = ends - size - 2
        inner = np.arange(len(flat)) - np.repeat(first, size + 2) - 1
        body = (inner >= 0) & (inner < np.repeat(size, size + 2))
        flat[body] = w.bytes[(np.repeat(w.start[at], size + 2) + inner)[body]]
        grams, owner = [], []
        word = np.repeat(np.arange(len(at)), size + 2)
        for n in (3, 4, 5):
            if len(flat) >= n:
                h = np.zeros(len(flat) - n + 1, np.uint64)
                for i in range(n):
                    h = h * np.uint64(0x100000001B3) + flat[i : len(flat) - n + 1 + i]
                own = word[: len(h)] == word[n - 1 :]
                grams.append((mix(h + np.uint64(n << 60)) & np.uint64(BUCKETS - 1)).astype(np.int64)[own])
                owner.append(word[: len(h)][own])
        self.gram = np.concatenate(grams) if grams else np.zeros(0, np.int64)
        self.gram_word = np.concatenate(owner) if owner else np.zeros(0, np.int64)
        order = np.argsort(self.gram_word, kind="stable")
        self.gram, self.gram_word = self.gram[order], self.gram_word[order]
        self.grams = np.bincount(self.gram_word, minlength=len(at))
        # windows: the first word of each, the words it has, the text it is of
        self.count = count = np.diff(w.first)
        steps = np.maximum(1, -(-(count - SPAN) // LEARN_STEP) + 1)
        self.text = np.repeat(np.arange(len(texts)), steps)
        nth = np.arange(len(self.text)) - np.repeat(np.cumsum(steps) - steps, steps)
        offset = np.minimum(nth * LEARN_STEP, np.repeat(np.maximum(count - SPAN, 0), steps))
        self.length = np.repeat(np.minimum(count, SPAN), steps)
        start = np.repeat(w.first[:-1], steps) + offset
        place = start[:, None] + np.arange(SPAN)
        inside = np.arange(SPAN) < self.length[:, None]
        self.window = np.where(inside, np.append(self.words, 0)[np.minimum(place, len(self.words))], len(at)).astype(np.int64)
        self.inside = inside.astype(np.float32)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Network:
    def __init__(self, seed: int = 1):
        r = np.random.default_rng(seed)
        normal = lambda *shape: (r.standard_normal(shape) / np.sqrt(shape[0])).astype(np.float32)
        self.p = {"words": np.zeros((BUCKETS, WORD_DIM), np.float32), "chars": (0.1 * r.standard_normal((BUCKETS, CHAR_DIM))).astype(np.float32)}
        for d in "fb":
            self.p |= {f"in_{d}": normal(WORD_DIM + CHAR_DIM, 3 * HIDDEN), f"bias_{d}": np.zeros(3 * HIDDEN, np.float32), f"rec_{d}": normal(HIDDEN, 3 * HIDDEN)}
        self.p |= {"att": normal(2 * HIDDEN, ATTENTION), "att_v": normal(ATTENTION, 1), "out": normal(2 * HIDDEN, 1), "out_b": np.full(1, -1.0, np.float32)}

    def inputs(self, f: Features, words: np.ndarray | None = None) -> np.ndarray:
        """The input of each distinct word; a last row for no word. words: the word embeddings, already looked up."""
        n = len(f.bucket)
        x = np.zeros((n + 1, WORD_DIM + CHAR_DIM), np.float32)
        x[:n, :WORD_DIM] = self.p["words"][f.bucket] if words is None else words
        if len(f.gram):
            first = np.cumsum(f.grams) - f.grams
            some = f.grams > 0
            x[:n][some, WORD_DIM:] = np.add.reduceat(self.p["chars"][f.gram], first[some], axis=0) / np.sqrt(f.grams[some])[:, None]
        return x

    def read(self, gates: np.ndarray, window: np.ndarray, inside: np.ndarray, d: str, keep: bool):
        """States of one direction (window, place, unit), and what backward() needs."""
        h = np.zeros((len(window), HIDDEN), np.float32)
        states, kept = np.zeros((len(window), SPAN, HIDDEN), np.float32), []
        rec = self.p[f"rec_{d}"]
        for t in range(SPAN) if d == "f" else range(SPAN - 1, -1, -1):
            g, q = gates[window[:, t]], h @ rec
            rz = sigmoid(g[:, : 2 * HIDDEN] + q[:, : 2 * HIDDEN])
            reset, update = rz[:, :HIDDEN], rz[:, HIDDEN:]
            new = np.tanh(g[:, 2 * HIDDEN :] + reset * q[:, 2 * HIDDEN :])
            m = inside[:, t : t + 1]
            before, h = h, m * (h + update * (new - h))
            states[:, t] = h
            if keep:
                kept.append((t, before, reset, update, new, q[:, 2 * HIDDEN :], m))
        return states, kept

    def pool(self, states: np.ndarray, inside: np.ndarray):
        hidden = np.tanh(states @ self.p["att"])
        e = (hidden @ self.p["att_v"])[..., 0]
        a = np.exp(e - e.max(axis=1, keepdims=True)) * inside
        a = a / np.maximum(a.sum(axis=1, keepdims=True), 1e-9)
        pooled = np.einsum("wt,wth->wh", a, states)
        return hidden, a, pooled, (pooled @ self.p["out"])[:, 0] + self.p["out_b"][0]

    def logits(self, f: Features, only: np.ndarray | slice = slice(None), x: np.ndarray | None = None) -> np.ndarray:
        """The logit of each window of f, or of those named. x: the inputs, if they are known."""
        x = self.inputs(f) if x is None else x
        gates = {d: x @ self.p[f"in_{d}"] + self.p[f"bias_{d}"] for d in "fb"}
        window, inside = f.window[only], f.inside[only]
        out = np.empty(len(window), np.float32)
        for i in range(0, len(out), 2048):
            w, m = window[i : i + 2048], inside[i : i + 2048]
            both = np.concatenate([self.read(gates[d], w, m, d, False)[0] for d in "fb"], axis=2)
            out[i : i + 2048] = self.pool(both, m)[3]
        return out

    def every_logit(self, f: Features, words: np.ndarray, x: np.ndarray | None = None) -> np.ndarray:
        """The logit of the window of SPAN words from each place of words (numbers of f's vocabulary).

        Windows of neighbouring starts are read side by side, so that a step's gates are a slice of the words' gates.
        With E = exp(-x), sigmoid(x) is 1 / (1 + E) and tanh(x / 2) is 2 / (1 + E) - 1: signs and factors are put into
        the weights. A window's first state depends on its first word alone and is taken for each distinct word.
        """
        n = len(words) - SPAN + 1
        x = self.inputs(f) if x is None else x
        factor = np.array([-1, -1, -2], np.float32)[:, None, None]
        by_gate = lambda w: np.ascontiguousarray(w.reshape(len(w), 3, HIDDEN).swapaxes(0, 1)) * factor
        rec, start, by_word, att, value = {}, {}, {}, {}, {}
        for k, d in enumerate("fb"):
            own = slice(k * HIDDEN, (k + 1) * HIDDEN)
            rec[d], att[d], value[d] = by_gate(self.p[f"rec_{d}"]), -2 * self.p["att"][own], self.p["out"][own]
            by_word[d] = by_gate(x @ self.p[f"in_{d}"] + self.p[f"bias_{d}"])
            with np.errstate(over="ignore"):  # 1 / (1 + inf) is 0, as it should be
                start[d] = (2 / (1 + np.exp(by_word[d][2])) - 1) / (1 + np.exp(by_word[d][1]))
        out = np.empty(n, np.float32)
        for a in range(0, n, BLOCK):
            size = min(BLOCK, n - a)
            hidden, more = np.empty((SPAN, size, ATTENTION), np.float32), np.empty((size, ATTENTION), np.float32)
            worth, three = np.empty((SPAN, size, 1), np.float32), np.empty((3, size, HIDDEN), np.float32)
            (reset, update, new), two = three, three[:2]
            here = words[a : a + size + SPAN - 1]
            with np.errstate(over="ignore"):
                for d in "fb":
                    gates = np.take(by_word[d], here, axis=1)
                    first, *steps = range(SPAN) if d == "f" else range(SPAN - 1, -1, -1)
                    h = np.take(start[d], here[first : first + size], axis=0)
                    for t in (first, *steps):
                        if t != first:
                            np.matmul(h, rec[d], out=three)
                            two += gates[:2, t : t + size]
                            np.exp(two, out=two)
                            two += 1
                            new /= reset
                            new += gates[2, t : t + size]
                            np.exp(new, out=new)
                            new += 1
                            np.divide(2, new, out=new)
                            new -= 1
                            new -= h
                            new /= update
                            h += new
                        if d == "f":
                            np.matmul(h, att[d], out=hidden[t])
                            np.matmul(h, value[d], out=worth[t])
                        else:
                            hidden[t] += np.matmul(h, att[d], out=more)
                            worth[t] += h @ value[d]
                np.exp(hidden, out=hidden)
            hidden += 1
            np.divide(2, hidden, out=hidden)  # tanh + 1: the attention doesn't change with a constant
            e = (hidden.reshape(-1, ATTENTION) @ self.p["att_v"]).reshape(SPAN, size)
            e = np.exp(e - e.max(axis=0))
            out[a : a + size] = (e * worth[..., 0]).sum(axis=0) / e.sum(axis=0)
        return out + self.p["out_b"][0]

    def scores(self, texts: list[str | None]) -> np.ndarray:
        out = np.zeros(len(texts))
        for i, j in slices([t or "" for t in texts]):
            f = Features(texts[i:j])
            x = self.inputs(f)
            long = f.count >= SPAN
            top = np.full(j - i, -np.inf)
            short = ~long[f.text]
            if short.any():
                top[f.text[short]] = self.logits(f, short, x)
            if long.any():
                # the long texts' words end to end; starts whose window would run into the next text don't count
                count = f.count[long]
                z = self.every_logit(f, f.words[np.repeat(long, f.count)], x)
                first = np.cumsum(count) - count
                left = np.repeat(first + count, count)[: len(z)] - np.arange(len(z))
                z[left < SPAN] = -np.inf
                top[long] = np.maximum.reduceat(z, first)
            out[i:j] = sigmoid(top)
        return out

    def learn(self, f: Features, label: np.ndarray, drop: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients of the mean loss over the texts of f. drop: distinct words whose own embedding is left out."""
        p = self.p
        words = p["words"][f.bucket] * ~drop[:, None]
        x = self.inputs(f, words)
        gates = {d: x @ p[f"in_{d}"] + p[f"bias_{d}"] for d in "fb"}
        runs = {d: self.read(gates[d], f.window, f.inside, d, True) for d in "fb"}
        states = np.concatenate([runs[d][0] for d in "fb"], axis=2)
        hidden, a, pooled, z = self.pool(states, f.inside)
        first = np.searchsorted(f.text, np.arange(len(label)))
        top = np.maximum.reduceat(z, first)
        e = np.exp(SOFT * (z - top[f.text]))
        total = np.add.reduceat(e, first)
        soft = top + np.log(total) / SOFT
        dz = (sigmoid(soft) - label)[f.text] / len(label) * e / total[f.text]
        dz = dz.astype(np.float32)

        g = {"out": pooled.T @ dz[:, None], "out_b": dz.sum(keepdims=True)}
        dpool = dz[:, None] * p["out"][:, 0]
        da = np.einsum("wh,wth->wt", dpool, states)
        de = a * (da - (a * da).sum(axis=1, keepdims=True))
        dhid = de[..., None] * p["att_v"][:, 0] * (1 - hidden**2)
        g["att_v"] = np.einsum("wta,wt->a", hidden, de)[:, None]
        g["att"] = np.einsum("wth,wta->ha", states, dhid)
        dstates = a[..., None] * dpool[:, None] + dhid @ p["att"].T

        dx = np.zeros_like(x)
        order = np.argsort(f.window.ravel(), kind="stable")
        place = f.window.ravel()[order]
        starts = np.flatnonzero(np.diff(place, prepend=-1))
        for k, d in enumerate("fb"):
            rec, carry = p[f"rec_{d}"], np.zeros((len(z), HIDDEN), np.float32)
            dgate, drec = np.zeros((len(z), SPAN, 3 * HIDDEN), np.float32), np.zeros_like(rec)
            for t, before, reset, update, new, q, m in reversed(runs[d][1]):
                dh = (dstates[:, t, k * HIDDEN : (k + 1) * HIDDEN] + carry) * m
                dnew = dh * update * (1 - new**2)
                dupdate = dh * (new - before) * update * (1 - update)
                dreset = dnew * q * reset * (1 - reset)
                dgate[:, t] = np.concatenate((dreset, dupdate, dnew), axis=1)
                dq = np.concatenate((dreset, dupdate, dnew * reset), axis=1)
                drec += before.T @ dq
                carry = dh * (1 - update) + dq @ rec.T
            by_word = np.zeros((len(x), 3 * HIDDEN), np.float32)
            by_word[place[starts]] = np.add.reduceat(dgate.reshape(-1, 3 * HIDDEN)[order], starts, axis=0)
            g |= {f"in_{d}": x.T @ by_word, f"bias_{d}": by_word.sum(axis=0), f"rec_{d}": drec}
            dx += by_word @ p[f"in_{d}"].T
        own = dx[:-1, :WORD_DIM] * ~drop[:, None]
        g["words"] = np.stack([np.bincount(f.bucket, weights=c, minlength=BUCKETS) for c in own.T], axis=1)
        per_gram = (dx[:-1, WORD_DIM:] / np.sqrt(np.maximum(f.grams, 1))[:, None])[f.gram_word]
        g["chars"] = np.stack([np.bincount(f.gram, weights=c, minlength=BUCKETS) for c in per_gram.T], axis=1)
        return g

    def fit(self, texts: list[str], labels: np.ndarray, steps: int = STEPS, seed: int = 2) -> Network:
        """Adam on batches with as many toxic as clean texts; the rate falls to a tenth."""
        r = np.random.default_rng(seed)
        kinds = [np.flatnonzero(labels == k) for k in (0, 1)]
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        s = {k: np.zeros_like(v) for k, v in self.p.items()}
        for step in range(1, steps + 1):
            chosen = np.concatenate([r.choice(kinds[0], 2 * BATCH // 3), r.choice(kinds[1], BATCH // 3)])
            f = Features([texts[i] for i in chosen])
            g = self.learn(f, labels[chosen].astype(np.float32), r.random(len(f.bucket)) < 0.3)
            rate = RATE * 0.1 ** (step / steps)
            for k, v in g.items():
                m[k] = 0.9 * m[k] + 0.1 * v
                s[k] = 0.99 * s[k] + 0.01 * v * v
                self.p[k] = (self.p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
        return self


def train(docs: DataFrame, labels: DataFrame, fold: int = 3, held_out: int = 1) -> Network | None:
    """A network fitted on a bounded sample of the labelled rows outside of the held-out fold; None without such rows."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & (remainder(F.col("doc_id"), fold) != held_out)).select("doc_id", "toxic")
    few = [known.where(F.col("toxic") == k).distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(2 * n) for k, n in ((0, SAMPLE_CLEAN), (1, SAMPLE_TOXIC))]
    picked = F.broadcast(few[0].union(few[1]))  # a bounded sample of ids
    rows = docs.select("doc_id", "text").join(picked, "doc_id").where(F.char_length("text") <= SAMPLE_CHARS)
    rows = rows.groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))  # one text for an id that repeats
    sample: dict[int, dict[int, str]] = {0: {}, 1: {}}
    for r in sorted(rows.collect(), key=lambda r: r["doc_id"]):
        sample[r["toxic"]][r["doc_id"]] = r["text"]
    clean, toxic = (list(sample[k].values())[:n] for k, n in ((0, SAMPLE_CLEAN), (1, SAMPLE_TOXIC)))
    if not clean or not toxic:
        return None
    return Network().fit(clean + toxic, np.repeat([0, 1], [len(clean), len(toxic)]))


def score(docs: DataFrame, network: Network | None, fold: int = 3, held_out: int = 1, least: float = 0.7) -> DataFrame:
    """doc_id, held_out, score and predicted (score >= least) of each row of docs (doc_id, text)."""
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(network)

    def run(batches):
        model = sent.value
        for b in portions(batches):
            s = model.scores(b.column("text").to_pylist()) if model else np.zeros(b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(s, pa.float64()), pa.array((s >= least).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select("doc_id", F.coalesce(remainder(F.col("doc_id"), fold) == held_out, F.lit(False)).alias("held_out"), "text")
    return rows.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, held_out boolean, score double, predicted int")


def without_toxic(docs: DataFrame, network: Network | None, least: float = 0.7) -> DataFrame:
    """The rows of docs that score under least, scored and kept in one pass."""
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(network)

    def run(batches):
        model = sent.value
        for b in portions(batches):
            s = model.scores(b.column("text").to_pylist()) if model else np.zeros(b.num_rows)
            yield b.filter(pa.array(s < least))

    return docs.mapInArrow(run, docs.schema)
