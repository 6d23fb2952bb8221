"""Language identification by a bidirectional gated recurrent network over bytes.

A byte enters as a row of a table, HIDDEN units run over a window of WINDOW bytes in either direction, every position
gets a probability for each language from both states, and a document's are the mean over all its bytes. Gates and
candidate use x / (1 + |x|) in place of tanh, which numpy computes several times as fast. Trained by backpropagation
through time on windows of a bounded sample of labelled rows (SAMPLE documents, STEPS steps of BATCH windows); all
windows of a whole text are labelled.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HIDDEN, WINDOW = 8, 64
SAMPLE, STEPS, BATCH, SPAN, RATE, SEED = 1200, 220, 256, 32, 0.02, 7
#: Of a long text training sees PARTS parts of PART characters, which bounds what reaches the driver.
PARTS, PART = 16, 128
#: Windows that are labelled at once; they bound a worker's memory.
AT_ONCE = 4096


def _soft(x: np.ndarray) -> np.ndarray:
    return x / (1 + np.abs(x))


@dataclass
class Network:
    """For each direction an input table (3 HIDDEN x 256) and recurrent weights (3 HIDDEN x HIDDEN), in order reset, update, candidate; then the output."""

    table: list[np.ndarray]
    back: list[np.ndarray]
    out: np.ndarray
    bias: np.ndarray
    langs: list[str]

    def states(self, x: np.ndarray, way: int) -> np.ndarray:
        """Hidden states (time, HIDDEN, windows) of bytes (time, windows)."""
        steps, n = x.shape
        hid, tab, rec = HIDDEN, self.table[way], self.back[way]
        h, a, u = np.zeros((hid, n), np.float32), np.empty((3 * hid, n), np.float32), np.empty((3 * hid, n), np.float32)
        gates, d2, d1 = a[: 2 * hid], np.empty((2 * hid, n), np.float32), np.empty((hid, n), np.float32)
        out = np.empty((steps, hid, n), np.float32)
        for t in range(steps) if way == 0 else range(steps - 1, -1, -1):
            np.take(tab, x[t], axis=1, out=a, mode="clip")
            np.matmul(rec, h, out=u)
            gates += u[: 2 * hid]
            np.abs(gates, out=d2)
            d2 += 1
            gates /= d2
            gates *= 0.5
            gates += 0.5
            c = u[2 * hid :]
            c *= gates[:hid]
            c += a[2 * hid :]
            np.abs(c, out=d1)
            d1 += 1
            c /= d1
            h -= c
            h *= gates[hid:]
            h += c
            out[t] = h
        return out

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        """(time, languages, windows)"""
        f, b = self.states(x, 0), self.states(x, 1)
        p = np.matmul(self.out[:, :HIDDEN], f)
        p += np.matmul(self.out[:, HIDDEN:], b)
        p += self.bias[:, None]
        p -= p.max(axis=1, keepdims=True)
        np.exp(p, out=p)
        p /= p.sum(axis=1, keepdims=True)
        return p

    def pooled(self, texts: list[bytes]) -> np.ndarray:
        """Mean probabilities over all bytes of each text (at least one byte each)."""
        sums = np.zeros((len(texts), len(self.langs)))
        sizes = np.array([len(t) for t in texts])
        windows = -(-sizes // WINDOW)
        raw = np.frombuffer(b"".join(t.ljust(w * WINDOW, b"\0") for t, w in zip(texts, windows.tolist(), strict=True)), np.uint8).reshape(-1, WINDOW)
        doc = np.repeat(np.arange(len(texts)), windows)
        last = np.cumsum(windows) - 1
        used = np.full(len(doc), WINDOW)
        used[last] = sizes - (windows - 1) * WINDOW
        by_size = np.argsort(used, kind="stable")  # short windows together: they need no steps beyond their longest
        for lo in range(0, len(doc), AT_ONCE):
            own = by_size[lo : lo + AT_ONCE]
            x = raw[own, : used[own].max()].T.astype(np.intp)
            p = self.probabilities(x)
            p *= (np.arange(len(x))[:, None] < used[own])[:, None, :]
            np.add.at(sums, doc[own], p.sum(axis=0).T)
        return sums / sizes[:, None]


def _windows(texts: list[bytes], langs: list[int], rng: np.random.Generator, n: int, classes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Random windows, as many of each language on average; their bytes (time, window), mask and language."""
    by = [np.flatnonzero(np.array(langs) == c) for c in range(classes)]
    pick = [int(rng.choice(by[c])) for c in rng.integers(0, classes, n)]
    x, mask = np.zeros((SPAN, n), np.intp), np.zeros((SPAN, n), np.float32)
    for k, i in enumerate(pick):
        t = texts[i]
        at = int(rng.integers(0, max(1, len(t) - SPAN + 1)))
        w = np.frombuffer(t[at : at + SPAN], np.uint8)
        x[: len(w), k], mask[: len(w), k] = w, 1
    return x, mask, np.array([langs[i] for i in pick])


def train(texts: list[bytes], names: list[str], seed: int = SEED) -> Network | None:
    """Backpropagation through time with Adam; None if there is nothing to learn from."""
    both = [(t, c) for t, c in zip(texts, names, strict=True) if t]
    if not both:
        return None
    texts, langs = [t for t, _ in both], sorted({c for _, c in both})
    y, rng, hid = [langs.index(c) for _, c in both], np.random.default_rng(seed), HIDDEN
    init = lambda *s, scale: (rng.standard_normal(s) * scale).astype(np.float32)
    net = Network([init(3 * hid, 256, scale=0.5) for _ in range(2)], [init(3 * hid, hid, scale=0.4) for _ in range(2)], init(len(langs), 2 * hid, scale=0.3), np.zeros(len(langs), np.float32), langs)
    weights = [*net.table, *net.back, net.out, net.bias]
    m, v = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights]
    for step in range(1, STEPS + 1):
        x, mask, lang = _windows(texts, y, rng, BATCH, len(langs))
        hot = (x[:, :, None] == np.arange(256)).astype(np.float32)
        kept = [[], []]
        states = []
        for way in range(2):
            h, hs = np.zeros((hid, BATCH), np.float32), np.empty((SPAN, hid, BATCH), np.float32)
            for t in range(SPAN) if way == 0 else range(SPAN - 1, -1, -1):
                a, u = net.table[way][:, x[t]], net.back[way] @ h
                s = a[: 2 * hid] + u[: 2 * hid]
                g = 0.5 * _soft(s) + 0.5
                c = a[2 * hid :] + g[:hid] * u[2 * hid :]
                n = _soft(c)
                kept[way].append((t, h, s, g, u[2 * hid :], c, n))
                h = n + g[hid:] * (h - n)
                hs[t] = h
            states.append(hs)
        p = net.out[:, :hid] @ states[0] + net.out[:, hid:] @ states[1] + net.bias[:, None]
        p = np.exp(p - p.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        p[:, lang, np.arange(BATCH)] -= 1
        p *= mask[:, None, :] / max(mask.sum(), 1)
        both_ = np.concatenate(states, axis=1)
        d_out, d_bias = np.einsum("tlb,thb->lh", p, both_), p.sum(axis=(0, 2))
        d_tab, d_rec = [np.zeros_like(w) for w in net.table], [np.zeros_like(w) for w in net.back]
        for way in range(2):
            from_out = np.matmul(net.out[:, way * hid : (way + 1) * hid].T, p)
            dh = np.zeros((hid, BATCH), np.float32)
            for t, h, s, g, u, c, n in reversed(kept[way]):
                dh = dh + from_out[t]
                dc = dh * (1 - g[hid:]) / (1 + np.abs(c)) ** 2
                ds = np.concatenate([dc * u, dh * (h - n)]) * 0.5 / (1 + np.abs(s)) ** 2
                du = np.concatenate([ds, dc * g[:hid]])
                d_tab[way] += np.concatenate([ds, dc]) @ hot[t]
                d_rec[way] += du @ h.T
                dh = dh * g[hid:] + net.back[way].T @ du
        grads = [*d_tab, *d_rec, d_out, d_bias]
        rate = RATE * (1 - step / (STEPS + 1)) ** 0.5
        for w, d, m_, v_ in zip(weights, grads, m, v, strict=True):
            m_ += 0.1 * (d - m_)
            v_ += 0.01 * (d * d - v_)
            w -= (rate * (m_ / (1 - 0.9**step)) / (np.sqrt(v_ / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return net


def remainder(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def excerpt(text: Column) -> Column:
    """What training sees of a text: all of it up to PARTS x PART characters, else so many parts, evenly spread."""
    n = F.length(text)
    at = F.transform(F.sequence(F.lit(0), F.lit(PARTS - 1)), lambda i: F.substring(text, (i * ((n - PART) / F.lit(PARTS - 1))).cast("int") + 1, F.lit(PART)))
    return F.when(n <= PARTS * PART, text).otherwise(F.array_join(at, ""))


def fit(docs: DataFrame) -> Network | None:
    """A network from at most SAMPLE rows of smallest hash among those with text, lang and remainder not 0."""
    rows = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull() & (remainder(F.col("doc_id")) != 0))
    rows = rows.select(F.xxhash64(F.lit("sample"), "doc_id").alias("h"), "doc_id", "text", "lang")
    most = [r[0] for r in rows.select("h").orderBy("h").limit(SAMPLE).collect()]
    if not most:
        return None
    # repeated rows share a hash, so the order goes on: the same sample whatever the partitioning
    own = rows.where(F.col("h") <= most[-1]).select("h", "lang", excerpt(F.col("text")).alias("text"))
    got = own.orderBy("h", "lang", "text").limit(SAMPLE).collect()
    return train([r["text"].encode("utf-8", "surrogatepass") for r in got], [r["lang"] for r in got])


class _Label:
    def __init__(self, net: Network | None):
        self.net = net

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            for lo in range(0, big.num_rows, 512):
                b = big.slice(lo, 512)
                texts = b.column("text_").to_pylist()
                name, score = ["und"] * len(texts), [0.0] * len(texts)
                # a letter is what Unicode calls one
                at = [i for i, t in enumerate(texts) if t and any(map(str.isalpha, t))]
                if at and self.net is not None:
                    p = self.net.pooled([texts[i].encode("utf-8", "surrogatepass") for i in at])
                    for i, row in zip(at, p, strict=True):
                        k = int(row.argmax())
                        name[i], score[i] = self.net.langs[k], float(min(1.0, row[k]))
                cols = [b.column(n) for n in b.schema.names if n != "text_"]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(name, pa.string()), pa.array(score, pa.float64())], names=[*(n for n in b.schema.names if n != "text_"), "lang_pred", "score"])


def identify(docs: DataFrame, net: Network | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of docs (doc_id, text, lang, ...).

    held_out: the row's remainder is 0, so training never saw it (false for a null doc_id, which isn't learned from
    either). `und` with score 0: null texts, texts without a letter, and all where nothing could be learned. The label is
    a function of the text alone, so repeated rows agree; ties go to the first language by name."""
    net = net or fit(docs)
    out = "doc_id long, held_out boolean, lang_pred string, score double"
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(remainder(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), F.col("text").alias("text_"))
    return base.mapInArrow(_Label(net), out)


#: A document whose pooled probability is below this belongs to no learned language; one that mixes three in equal parts stays.
LEAST_SCORE = 0.3


def known_language(docs: DataFrame) -> DataFrame:
    """The rows of docs whose language is identified; `und` and scores under LEAST_SCORE are rejected."""
    # the row travels whole in one column, so no name of its own can clash
    base = docs.select(F.struct(*docs.columns).alias("row"), F.col("text").alias("text_"))
    out = base.mapInArrow(_Label(fit(docs)), f"row {base.schema['row'].dataType.simpleString()}, lang_pred string, score double")
    return out.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select("row.*")
