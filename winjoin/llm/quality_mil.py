"""Quality classifier: gated-attention multiple-instance learning.

A document is a bag of passages of `PASSAGE_WORDS` words. Each passage is encoded from its bytes and
words (shares of character classes, word lengths, repetition, case). A hidden layer embeds it, a gated
attention tanh(Vh) * sigmoid(Uh) weighs it inside its document, and a logistic head scores the weighted
sum. Only document labels are used; what the attention finds is which passages decide.

Fitting takes labelled documents in hash order of their ids, at most `max_bags` of them and as many as hold
`max_passages` passages together; each of them counts with all its passages. Scoring reads every passage of
every text.

Defined cases: null and empty texts are one passage without words and get a score; labels that are null
or of a held-out document are not learned from; repeated labels of a document count by their maximum;
repeated rows get equal scores; without any usable label every score is 0.5; an empty table gives an
empty result; other columns pass through or are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

PASSAGE_WORDS, MAX_BAGS, MAX_PASSAGES, THRESHOLD = 48, 3000, 60_000, 0.3

_CLASSES = [b"aeiou", b"bcdfghjklmnpqrstvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" ", b"\n\r", b"\t", b".", b",", b"!", b"?", b"|", b"*", b"%&$#@", b"<>{}[]()=/\\~^_+", b"-'\"`:;"]
_CLASS = np.zeros(256, np.int64)
for _n, _c in enumerate(_CLASSES, 1):
    _CLASS[list(_c)] = _n
_CLASS[0x80:] = len(_CLASSES) + 1
_KINDS = len(_CLASSES) + 2
WIDTH = _KINDS + 7


def encode(buf: np.ndarray, off: np.ndarray, size: int = PASSAGE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Passage features of some texts: (text index of each passage, features)."""
    n_docs = len(off) - 1
    w = tv.words(buf, off)
    pos = w.position()
    head = np.flatnonzero(pos % size == 0)
    docs = np.r_[w.doc[head], np.flatnonzero(w.counts == 0)]
    begin = np.r_[np.where(pos[head] == 0, off[w.doc[head]], w.start[head]), off[:-1][w.counts == 0]]
    order = np.argsort(docs, kind="stable")
    docs, begin = docs[order], begin[order]
    n = len(docs)
    end = np.r_[begin[1:], off[-1]] if n else begin
    of_byte = np.repeat(np.arange(n), end - begin)
    x = np.zeros((n, WIDTH))
    x[:, :_KINDS] = np.bincount(of_byte * _KINDS + _CLASS[buf[begin[0] if n else 0 :]], minlength=n * _KINDS).reshape(n, _KINDS)
    bytes_ = np.maximum(end - begin, 1)
    upper = x[:, 3].copy()
    x[:, :_KINDS] = np.sqrt(x[:, :_KINDS] / bytes_[:, None])
    if len(w.hash):
        p = np.searchsorted(begin, w.start, side="right") - 1
        length = (w.end - w.start).astype(float)
        count = np.bincount(p, minlength=n)
        c = np.maximum(count, 1)
        same = np.r_[False, (w.hash[1:] == w.hash[:-1]) & (p[1:] == p[:-1])]
        key = np.lexsort((w.hash, p))
        fresh = np.r_[True, (p[key][1:] != p[key][:-1]) | (w.hash[key][1:] != w.hash[key][:-1])]
        mean = np.bincount(p, length, n) / c
        x[:, _KINDS] = mean / 10
        x[:, _KINDS + 1] = np.sqrt(np.maximum(np.bincount(p, length**2, n) / c - mean**2, 0)) / 10
        x[:, _KINDS + 2] = np.bincount(p, same, n) / c
        x[:, _KINDS + 3] = np.bincount(p[key], fresh, n) / c
        x[:, _KINDS + 4] = np.bincount(p, length == 1, n) / c
        x[:, _KINDS + 5] = upper / np.maximum(np.bincount(p, length, n), 1)
        x[:, _KINDS + 6] = np.log1p(count) / 5
    assert n_docs == 0 or docs[-1] == n_docs - 1
    return docs, x


class AttentionMil:
    """Embedding, gated attention and logistic head, fitted by full-batch Adam."""

    def __init__(self, width: int = WIDTH, hidden: int = 24, gate: int = 12, seed: int = 5):
        r = np.random.default_rng(seed)
        self.mean, self.scale, self.bias_only = np.zeros(width), np.ones(width), True
        self.p = {"W": r.normal(0, width**-0.5, (width, hidden)), "b": np.zeros(hidden), "V": r.normal(0, hidden**-0.5, (hidden, gate)), "U": r.normal(0, hidden**-0.5, (hidden, gate)), "a": r.normal(0, gate**-0.5, gate), "w": r.normal(0, hidden**-0.5, hidden), "c": np.zeros(1)}

    def _forward(self, z: np.ndarray, starts: np.ndarray, bag: np.ndarray):
        p = self.p
        h = np.tanh(z @ p["W"] + p["b"])
        t, g = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
        e = (t * g) @ p["a"]
        e = np.exp(e - np.maximum.reduceat(e, starts)[bag])
        att = e / np.add.reduceat(e, starts)[bag]
        pooled = np.add.reduceat(att[:, None] * h, starts)
        return h, t, g, att, pooled, pooled @ p["w"] + p["c"][0]

    def fit(self, x: np.ndarray, bag: np.ndarray, y: np.ndarray, steps: int = 250, rate: float = 0.02, decay: float = 1e-4) -> "AttentionMil":
        self.bias_only = False
        self.mean, self.scale = x.mean(axis=0), x.std(axis=0) + 1e-3
        z = self._scaled(x)
        starts = np.flatnonzero(np.r_[True, bag[1:] != bag[:-1]])
        bag = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(bag)]))
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(u) for k, u in self.p.items()}
        for step in range(1, steps + 1):
            p = self.p
            h, t, g, att, pooled, logit = self._forward(z, starts, bag)
            err = (1 / (1 + np.exp(-logit)) - y) / len(y)
            d_h = att[:, None] * err[bag, None] * p["w"]
            d_att = err[bag] * (h @ p["w"])
            d_e = att * (d_att - np.add.reduceat(att * d_att, starts)[bag])
            d_t, d_g = d_e[:, None] * p["a"] * g * (1 - t * t), d_e[:, None] * p["a"] * t * g * (1 - g)
            d_h = d_h + d_t @ p["V"].T + d_g @ p["U"].T
            d_z = d_h * (1 - h * h)
            grad = {"W": z.T @ d_z, "b": d_z.sum(axis=0), "V": h.T @ d_t, "U": h.T @ d_g, "a": d_e @ (t * g), "w": pooled.T @ err, "c": np.array([err.sum()])}
            for k in p:
                gk = grad[k] + decay * p[k]
                m[k] = 0.9 * m[k] + 0.1 * gk
                v[k] = 0.999 * v[k] + 0.001 * gk * gk
                p[k] = p[k] - rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
        return self

    def _scaled(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.scale, -6, 6)

    def score(self, bag: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
        if self.bias_only or not n:
            return np.full(n, 0.5)
        starts = np.flatnonzero(np.r_[True, bag[1:] != bag[:-1]])
        return 1 / (1 + np.exp(-self._forward(self._scaled(x), starts, bag)[-1]))


def fit_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", held_out: tuple[int, int] = (5, 0), max_bags: int = MAX_BAGS, max_passages: int = MAX_PASSAGES) -> AttentionMil:
    """Fit on a bounded sample of labelled documents outside the held-out fold."""
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~runtime.in_fold(id_col, *held_out))
    known = known.groupBy(F.col(id_col).alias("doc_id")).agg(F.max(F.col(label_col)).cast("int").alias("y"))
    picked = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_bags)
    bags = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text")).join(F.broadcast(picked), "doc_id").select("doc_id", "y", "text")
    bags = runtime.materialise(bags, "bags")

    def sizes(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                n = -(-tv.words(buf, off).counts // PASSAGE_WORDS)
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j].cast(pa.int64()), pa.array(np.maximum(n, 1))], names=["doc_id", "n"])

    count = bags.mapInArrow(sizes, "doc_id long, n long").withColumn("place", F.xxhash64("doc_id"))
    so_far = F.sum("n").over(Window.orderBy("place", "doc_id"))
    count = count.withColumn("so_far", so_far)  # at most max_bags ids, and their repeats
    bags = bags.join(F.broadcast(count.where(F.col("so_far") <= max_passages).select("doc_id").distinct()), "doc_id")

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                of, x = encode(buf, off)
                at = np.searchsorted(of, np.arange(j - i + 1))
                rows = [x[p:q] for p, q in zip(at, at[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j].cast(pa.int64()), b.column("y")[i:j], pa.array([r.astype(np.float32).tobytes() for r in rows], pa.binary())], names=["doc_id", "y", "x"])

    got = bags.mapInArrow(run, "doc_id long, y int, x binary").toArrow().sort_by([("doc_id", "ascending")])
    model = AttentionMil()
    if not got.num_rows:
        return model
    xs = [np.frombuffer(v, np.float32).reshape(-1, WIDTH) for v in got.column("x").to_pylist()]
    bag = np.repeat(np.arange(len(xs)), [len(v) for v in xs])
    return model.fit(np.concatenate(xs).astype(float), bag, np.array(got.column("y").to_pylist(), float))


def score_quality(docs: DataFrame, model: AttentionMil, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """docs with the score as one more column."""
    runtime.bound_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            out = [np.zeros(0)]
            for i, j, buf, off in tv.pieces(b.column(b.schema.get_field_index(text_col))):
                of, x = encode(buf, off)
                out.append(shared.value.score(of, x, j - i))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.concatenate(out))], names=[*b.schema.names, score_col])

    return docs.mapInArrow(run, runtime.with_columns(docs, f"`{score_col}` double"))


def accepted(score: Column, threshold: float = THRESHOLD) -> Column:
    return (score >= threshold).cast("int")
