"""Exchange clustering and class-based scores against plain versions."""

import collections
import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from winjoin.llm import brown_lm as m
from winjoin.llm import textvec as tv


def test_gains_equal_recomputed_likelihoods():
    r = np.random.default_rng(4)
    n_words, n_classes = 12, 4
    n = n_words + 2
    pairs = r.poisson(1.5, (n, n)).astype(float)
    cls = np.r_[r.integers(0, n_classes, n_words), n_classes, n_classes + 1]
    table_of = lambda c: np.array([[pairs[np.ix_(c == i, c == j)].sum() for j in range(n_classes + 2)] for i in range(n_classes + 2)])
    table = table_of(cls)
    for w in range(n_words):
        side = lambda v: np.bincount(cls, v, n_classes + 2)
        gain = m.exchange_gains(table, side(pairs[w]), side(pairs[:, w]), pairs[w, w], int(cls[w]), n_classes)
        plain = []
        for k in range(n_classes):
            other = cls.copy()
            other[w] = k
            plain.append(m.likelihood(table_of(other)))
        assert np.allclose(gain - gain[0], np.array(plain) - plain[0], atol=1e-8)


def test_exchange_finds_the_classes(spark):
    """Words of two kinds that follow each other by kind fall into one class a kind, and no round lowers the likelihood."""
    r = np.random.default_rng(2)
    kinds = np.r_[np.zeros(10, int), np.ones(10, int)]
    seq = [int(r.choice(np.flatnonzero(kinds == i % 2))) for i in range(6000)]
    end = 20 + m.SHAPES
    counts = collections.Counter(zip([end, *seq], [*seq, end], strict=True))
    pairs = spark.createDataFrame([(a, b, n) for (a, b), n in counts.items()], "a int, b int, n long")
    start, _ = m.exchange_clusters(pairs, 20, 2, rounds=0)
    cls, table = m.exchange_clusters(pairs, 20, 2, rounds=10)
    flow = np.zeros_like(table)
    for (a, b), n in counts.items():
        flow[cls[a], cls[b]] += n
    assert (flow == table).all() and len(set(cls[:10])) == 1 and len(set(cls[10:20])) == 1 and cls[0] != cls[10]
    assert not (start == cls).all()


@pytest.fixture(scope="module")
def fitted(spark, sf):
    train = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id % 3 <> 0").select(F.col("text").cast("binary").alias("text"))
    model, vocab, n_tokens, n_types = m.fit_brown(train, head=300)
    texts = [bytes(r["text"] or b"") for r in train.collect()]
    return model, {r["h"]: r for r in vocab.collect()}, texts, n_tokens, n_types


def test_probabilities_sum_to_one(fitted):
    model, vocab, *_ = fitted
    assert np.allclose((10**model.step).sum(axis=1), 1)
    mass = np.zeros(len(model.step))
    seen = set()
    for h, c, k in zip(model.head.view(np.int64).tolist(), model.head_count.tolist(), model.head_class.tolist(), strict=True):
        mass[k] += c + 1
        seen.add(h)
    for h, r in vocab.items():
        if h not in seen:
            mass[r["k"]] += r["c"] + 1
    shape = slice(len(mass) - m.SHAPES - 1, len(mass) - 1)
    mass[shape] += 1  # unseen words
    used = mass > 0
    assert np.allclose(mass[used] / 10 ** model.room[used], 1)


def test_counts_and_scores_by_hand(spark, sf, fitted):
    """Whole scores from the model's own tables, token by token, as the joined ones."""
    model, vocab, texts, n_tokens, n_types = fitted
    count = collections.Counter(itertools.chain.from_iterable(tv.hash_words([t])[0].view(np.int64).tolist() for t in texts))
    assert n_tokens == sum(count.values()) + len(texts) and n_types == len(count) + 1
    assert all(vocab[h]["c"] == count[h] for h in vocab)
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id % 3 = 0 AND doc_id < 60")
    again = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id % 3 <> 0 OR doc_id < 60")
    # the same model: fold (3, r) by crc32 differs from doc_id % 3, so train and score are given apart
    both = {r["doc_id"]: r["score"] for r in m.score_texts(docs, held_out=(1, 5), head=300).collect()}
    assert again.count() > 0 and len(both) == docs.count()
    own = docs.select("doc_id", F.col("text").cast("binary").alias("text"))
    model, vocab, *_ = m.fit_brown(own.select("text"), head=300)
    table = {r["h"]: r for r in vocab.collect()}
    head = {h: (c, k) for h, c, k in zip(model.head.tolist(), model.head_count.tolist(), model.head_class.tolist(), strict=True)}
    for r in own.collect():
        raw = bytes(r["text"] or b"")
        buf = np.frombuffer(raw, np.uint8)
        w = tv.words(buf, np.array([0, len(raw)]))
        _, sym = m.symbols(w, buf, model.clustered, model.number)
        before, total = len(model.price) - 1, 0.0
        for h, s in zip([*w.hash.tolist(), int(m._END)], sym.tolist(), strict=True):
            signed = h - (1 << 64) if h >= 1 << 63 else h
            c, k = head[h] if h in head else (table[signed]["c"], table[signed]["k"]) if signed in table else (0, model.cls[s])
            total += model.price[before, k] + math.log10(c + 1)
            before = model.cls[s]
        assert math.isclose(total, both[r["doc_id"]], rel_tol=1e-9, abs_tol=1e-9)


def test_sizes_grow_with_the_vocabulary():
    words = [m.exchanged_words(v) for v in (0, 1, 10, 10**4, 10**6, 10**10)]
    assert words == [0, 1, 10, 400, 4000, 400_000] and [m.class_count(w) for w in words] == [1, 1, 4, 20, 64, 633]


def test_held_out_perplexity_beats_shapes_alone(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    per = lambda **o: m.score_texts(docs, **o).join(docs.select("doc_id"), "doc_id").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2).agg(F.sum("score") / F.sum("n_tokens")).first()[0]
    assert per() > per(rounds=0) + 0.1
