"""Scores from a Brown class-based bigram model, beside an add-one unigram base.

Exchange clustering puts the most frequent words into classes that maximise the likelihood of class
bigrams: every word's neighbours are counted over all training documents, and in rounds half of the words
move, each to the class that raises the likelihood most, until no round gains. Words and classes grow with
the vocabulary V: 4 * sqrt(V) words are exchanged among as many classes as the root of that. Every other
word seen at least `SUPPORT` times joins the class under which its own contexts are likeliest. Words seen
less often, and words of no training document, belong to a class by their shape (length, ending, alphabet), so
that what is seen seldom tells how likely the unseen is.

A token costs log10 P(class | class before) + log10 P(word | class). As what comes before, exchanged words
stand for their class and all others for their shape; as what is predicted, every word has its class. So a
token's price needs its own class and what the words around it look like, and classes of rare words meet
the documents in a join, per document pre-aggregated: the vocabulary stays a table of any size. What
travels to workers is the `HEAD` most frequent words (or the exchanged ones, if more) and the class
transitions, about 4 * sqrt(V) numbers too. Words are known by 64-bit hashes.

Emission is add-one inside each class; a shape class keeps one share for unseen words, as the base does for
the whole vocabulary. Transitions are smoothed towards the classes' shares. Both sum to one.

Defined cases: null and empty texts are one end token; a null id trains; without training documents all
counts are 0 and the base is 0 for the single unseen type; repeated rows get a result each; an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

HEAD, SHAPES, SUPPORT, ROUNDS, STRENGTH, PRIOR = 50_000, 18, 4, 10, 20.0, 2.0
_END = tv.mix(np.array([0xE0D], np.uint64))[0]


def exchanged_words(types: int) -> int:
    """How many words of a vocabulary are exchanged."""
    return min(types, math.ceil(4 * math.sqrt(types)))


def class_count(words: int) -> int:
    return max(1, math.isqrt(max(0, words - 1)) + 1)


def shapes(w: tv.Words, buf: np.ndarray) -> np.ndarray:
    """Shape class of each word: ending (letter, stop, other) x alphabet x length."""
    last = buf[w.end - 1]
    ending = np.where(np.isin(last, [46, 33, 63]), 1, np.where(tv.ALNUM[tv._LOWER[last]], 0, 2))
    high = np.r_[0, np.cumsum(buf >= 0x80)]
    foreign = (high[w.end] > high[w.start]).astype(np.int64)
    length = np.searchsorted([5, 10], w.end - w.start, side="right")
    return ending * 6 + foreign * 3 + length


def symbols(w: tv.Words, buf: np.ndarray, clustered: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Text index and symbol of each token, with one end token a text: clustered words by number, then shapes, then the end."""
    m = len(clustered)
    at = tv.lookup(clustered, w.hash)
    own = np.where(at >= 0, number[at] if m else 0, m + shapes(w, buf))
    n_docs = len(w.counts)
    out, of = np.full(len(own) + n_docs, m + SHAPES), np.zeros(len(own) + n_docs, np.int64)
    spot = np.arange(len(own)) + w.doc
    out[spot], of[spot] = own, w.doc
    of[w.first[1:] + np.arange(n_docs)] = np.arange(n_docs)
    return of, out


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def likelihood(table: np.ndarray) -> float:
    """Log likelihood of class bigrams, up to what no exchange changes."""
    return float(_xlogx(table).sum() - _xlogx(table.sum(axis=1)).sum() - _xlogx(table.sum(axis=0)).sum())


def exchange_gains(table: np.ndarray, right: np.ndarray, left: np.ndarray, both: float, own: int, n_classes: int) -> np.ndarray:
    """Likelihood for the word in each class, less that without the word. table: class bigram counts; right, left: the
    word's successors and predecessors by class, itself included; both: how often it follows itself."""
    right, left, table = right.astype(float), left.astype(float), table.astype(float)
    right[own] -= both
    left[own] -= both
    table[own] -= right
    table[:, own] -= left
    table[own, own] -= both
    d = np.arange(n_classes)
    t, u = table[:n_classes], table[:, :n_classes].T
    hit, met = right > 0, left > 0  # classes that never stand beside the word add nothing
    gain = (_xlogx(t[:, hit] + right[hit]) - _xlogx(t[:, hit])).sum(axis=1) + (_xlogx(u[:, met] + left[met]) - _xlogx(u[:, met])).sum(axis=1)
    diag, r, l = table[d, d], right[d], left[d]
    gain += _xlogx(diag + r + l + both) - _xlogx(diag) - (_xlogx(diag + r) - _xlogx(diag)) - (_xlogx(diag + l) - _xlogx(diag))
    # rows and columns of the classes around the word hold it wherever it goes
    out, into = table.sum(axis=1)[d] + left[d], table.sum(axis=0)[d] + right[d]
    return gain - (_xlogx(out + right.sum() + both) - _xlogx(out) + _xlogx(into + left.sum() + both) - _xlogx(into))


def _ragged(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, first and second field of a list-of-structs column's items."""
    col = batch.column(name)
    rows = np.repeat(np.arange(batch.num_rows), np.diff(col.offsets.to_numpy()))
    items = col.flatten()
    return rows, items.field(0).to_numpy(), items.field(1).to_numpy()


def exchange_clusters(pairs: DataFrame, n_words: int, n_classes: int, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Class of every symbol, and the class bigram counts: symbols below n_words are exchanged, the rest keep classes of their own.

    pairs: a, b, n of adjacent symbols, n_words + SHAPES + 1 of them. A row a word holds its neighbours, at most
    one entry a symbol; rounds read these rows and send back one class a word."""
    spark = pairs.sparkSession
    n = n_words + SHAPES + 1
    total = n_classes + SHAPES + 1
    cls = np.r_[np.arange(n_words) % n_classes, n_classes + np.arange(n - n_words)]
    right = pairs.groupBy(F.col("a").alias("w")).agg(F.collect_list(F.struct(F.col("b").alias("s"), "n")).alias("after"))
    left = pairs.groupBy(F.col("b").alias("w")).agg(F.collect_list(F.struct(F.col("a").alias("s"), "n")).alias("before"))
    rows = runtime.materialise(right.join(left, "w", "full"), "neighbours").select("w", *[F.coalesce(c, F.array().cast("array<struct<s:int,n:long>>")).alias(c) for c in ("after", "before")])

    def class_table(cls: np.ndarray) -> np.ndarray:
        shared = spark.sparkContext.broadcast(cls)

        def run(batches):
            table = np.zeros(total * total)
            for b in batches:
                row, other, count = _ragged(b, "after")
                w = b.column("w").to_numpy()
                table += np.bincount(shared.value[w[row]] * total + shared.value[other], count, total * total)
            at = np.flatnonzero(table)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(table[at].astype(np.int64))], names=["cell", "n"])

        got = rows.select("w", "after").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
        out = np.zeros(total * total)
        out[got.column("cell").to_numpy()] = got.column("n").to_numpy()
        return out.reshape(total, total)

    def moved(cls: np.ndarray, table: np.ndarray, half: int) -> np.ndarray:
        shared = spark.sparkContext.broadcast((cls, table))

        def run(batches):
            cls, table = shared.value
            for b in batches:
                w = b.column("w").to_numpy()
                sides = []
                for name in ("after", "before"):
                    row, other, count = _ragged(b, name)
                    m = np.bincount(row * total + cls[other], count, len(w) * total).reshape(len(w), total)
                    self_ = np.bincount(row[other == w[row]], count[other == w[row]], len(w))
                    sides.append((m, self_))
                to = cls[w]
                for i, v in enumerate(w.tolist()):
                    gain = exchange_gains(table, sides[0][0][i], sides[1][0][i], sides[0][1][i], int(cls[v]), n_classes)
                    best = int(gain.argmax())
                    if gain[best] > gain[cls[v]] + 1e-6:
                        to[i] = best
                yield pa.RecordBatch.from_arrays([pa.array(w), pa.array(to.astype(np.int32))], names=["w", "k"])

        turn = (F.col("w") < n_words) & (F.pmod(F.xxhash64("w"), F.lit(2)) == half)
        got = rows.where(turn).mapInArrow(run, "w int, k int").toArrow()
        out = cls.copy()
        out[got.column("w").to_numpy()] = got.column("k").to_numpy()
        return out

    table = class_table(cls)
    best, idle = likelihood(table), 0
    for i in range(rounds if n_classes > 1 else 0):
        new = moved(cls, table, i % 2)
        new_table = class_table(new)
        value = likelihood(new_table)
        # words of one half move at once; a round in which that does harm is not taken
        idle = 0 if value > best + 1e-4 * abs(best) else idle + 1
        if value > best:
            cls, table, best = new, new_table, value
        if idle == 2:
            break
    return cls, table


class BrownModel:
    """What workers need: exchanged words, the head's counts and classes, class transitions and class sizes.

    flow: training tokens by class before and class; types: seen words by class. The last SHAPES + 1 classes are shapes and the end."""

    def __init__(self, head: np.ndarray, head_count: np.ndarray, head_class: np.ndarray, clustered: np.ndarray, number: np.ndarray, cls: np.ndarray, flow: np.ndarray, types: np.ndarray):
        self.head, self.head_count, self.head_class, self.clustered, self.number, self.cls = head, head_count, head_class, clustered, number, cls
        k = len(flow)
        size = flow.sum(axis=0)
        share = (size + 1) / (size.sum() + k)
        self.step = np.log10((flow + STRENGTH * share) / (flow.sum(axis=1, keepdims=True) + STRENGTH))
        unseen = np.r_[np.zeros(k - SHAPES - 1), np.ones(SHAPES), 0]
        self.room = np.log10(np.maximum(size + types + unseen, 1))
        self.price = self.step - self.room  # by class before and class; a word adds log10(count + 1)

    def walk(self, buf: np.ndarray, off: np.ndarray):
        """Per text: tokens, known head tokens, log10(c + 1) over head tokens, class part; and its other words by class before.

        Other words are priced by their shape, which holds unless the vocabulary knows them."""
        w = tv.words(buf, off)
        of, sym = symbols(w, buf, self.clustered, self.number)
        context = self.cls[sym]
        before = np.r_[self.cls[-1], context[:-1]]
        n_docs = len(off) - 1
        token = np.full(len(of), _END, np.uint64)
        token[np.arange(len(w.hash)) + w.doc] = w.hash
        at = tv.lookup(self.head, token)
        hit = at >= 0
        k = np.where(hit, self.head_class[at] if len(self.head) else 0, context)
        part = np.bincount(of, self.price[before, k], n_docs)
        known = np.bincount(of[hit], minlength=n_docs)
        logs = np.bincount(of[hit], np.log10(self.head_count[at[hit]] + 1.0), n_docs)
        rest, doc, prior = token[~hit], of[~hit], before[~hit]
        order = np.lexsort((prior, rest, doc))
        rest, doc, prior = rest[order], doc[order], prior[order]
        new = np.flatnonzero(np.r_[True, (doc[1:] != doc[:-1]) | (rest[1:] != rest[:-1]) | (prior[1:] != prior[:-1])]) if len(rest) else np.zeros(0, np.int64)
        times = np.diff(np.r_[new, len(rest)])
        return w.counts + 1, known, logs, part, doc[new], rest[new], prior[new], times


def word_counts(texts: DataFrame, text_col: str = "text") -> DataFrame:
    """hash, shape (-1: the end), count over all tokens of the texts; partial sums leave each task every few megabytes."""

    def run(batches):
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def flush():
            h, s, c = (np.concatenate(x) for x in zip(*held, strict=True))
            u, first, back = np.unique(h, return_index=True, return_inverse=True)
            held[:] = []
            total = np.bincount(back, c, len(u)).astype(np.int64)
            return u, s[first], total

        size = 0
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column(0)):
                w = tv.words(buf, off)
                u, first, c = np.unique(w.hash, return_index=True, return_counts=True)
                one = tv.Words(w.doc[first], w.start[first], w.end[first], u, w.counts)
                held.append((np.r_[u, _END], np.r_[shapes(one, buf), -1], np.r_[c, j - i]))
                size += len(u)
                if size > 2_000_000:
                    u, s, c = flush()
                    yield pa.RecordBatch.from_arrays([pa.array(u.view(np.int64)), pa.array(s.astype(np.int32)), pa.array(c)], names=["h", "shape", "c"])
                    size = 0
        if held:
            u, s, c = flush()
            yield pa.RecordBatch.from_arrays([pa.array(u.view(np.int64)), pa.array(s.astype(np.int32)), pa.array(c)], names=["h", "shape", "c"])

    parts = texts.select(F.col(text_col).cast("binary").alias("text")).mapInArrow(run, "h long, shape int, c long")
    return parts.groupBy("h", "shape").agg(F.sum("c").alias("c"))


def _flushed(held: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
    """Distinct keys (all columns but the last) with their summed counts."""
    cols = [np.concatenate(x) for x in zip(*held, strict=True)]
    held.clear()
    order = np.lexsort(cols[:-1])
    cols = [c[order] for c in cols]
    new = np.flatnonzero(np.r_[True, np.any([c[1:] != c[:-1] for c in cols[:-1]], axis=0)]) if len(order) else order
    return (*[c[new] for c in cols[:-1]], np.add.reduceat(cols[-1], new) if len(new) else cols[-1])


def _combined(parts, names: list[str], types: list, limit: int = 1_000_000):
    """Arrow batches of the combined counts of an iterator of column tuples, whenever so many rows are held."""
    held, size = [], 0
    for p in parts:
        held.append(_flushed([p]))
        size += len(held[-1][0])
        if size > limit:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(_flushed(held), types, strict=True)], names=names)
            size = 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(_flushed(held), types, strict=True)], names=names)


def pair_counts(texts: DataFrame, clustered: np.ndarray, number: np.ndarray) -> DataFrame:
    """a, b, n of adjacent symbols over all texts (one binary column)."""
    end = len(clustered) + SHAPES
    shared = texts.sparkSession.sparkContext.broadcast((clustered, number))

    def run(batches):
        def parts():
            for b in batches:
                for _, _, buf, off in tv.pieces(b.column(0)):
                    _, sym = symbols(tv.words(buf, off), buf, *shared.value)
                    yield np.r_[end, sym[:-1]], sym, np.ones(len(sym), np.int64)

        yield from _combined(parts(), ["a", "b", "n"], [pa.int32(), pa.int32(), pa.int64()])

    return texts.mapInArrow(run, "a int, b int, n long").groupBy("a", "b").agg(F.sum("n").alias("n"))


def join_classes(texts: DataFrame, clustered: np.ndarray, number: np.ndarray, cls: np.ndarray, flow: np.ndarray, support: int = SUPPORT) -> DataFrame:
    """Class of every seen word that was not exchanged: kind 0 rows hold h, c, k, shape; kind 1 rows hold flow cells in h and counts in c.

    flow: counts of exchanged words and ends by class before and class. A word joins the class k that gives most to
    its contexts l: sum of n(l) * log P(k | l) less tokens * log(class size), with its own shape class among the
    choices and PRIOR tokens of the classes' own shares on every side."""
    total = len(flow)
    size = flow.sum(axis=0)
    share = (size + 1) / (size.sum() + total)
    step = np.log((flow + STRENGTH * share) / (flow.sum(axis=1, keepdims=True) + STRENGTH))
    bias = PRIOR * np.log(share) - np.log(size + 1)
    shared = texts.sparkSession.sparkContext.broadcast((clustered, number, cls, step, bias))
    first_shape = total - SHAPES - 1

    def contexts(batches):
        clustered, number, cls, *_ = shared.value

        def parts():
            for b in batches:
                for _, _, buf, off in tv.pieces(b.column(0)):
                    w = tv.words(buf, off)
                    of, sym = symbols(w, buf, clustered, number)
                    spot = np.arange(len(w.hash)) + w.doc
                    before = np.r_[cls[-1], cls[sym[:-1]]][spot]
                    other = sym[spot] >= len(clustered)
                    yield w.hash[other].view(np.int64), sym[spot][other] - len(clustered), before[other], np.ones(int(other.sum()), np.int64)

        yield from _combined(parts(), ["h", "shape", "l", "n"], [pa.int64(), pa.int8(), pa.int16(), pa.int64()])

    def choose(batches):
        _, _, _, step, bias = shared.value
        table = np.zeros(total * total)
        for b in batches:
            row, l, n = _ragged(b, "contexts")
            m = b.num_rows
            c = np.bincount(row, n, m).astype(np.int64)
            score = np.zeros((m, total))
            at = np.r_[0, np.cumsum(np.bincount(row, minlength=m))][:-1]
            if len(row):
                score = np.add.reduceat(n[:, None] * step[l], at) + bias - (c - 1)[:, None] * np.log(size + 1)
            own = b.column("shape").to_numpy().astype(np.int64)
            mine = score[np.arange(m), first_shape + own]
            k = np.c_[score[:, :first_shape], mine].argmax(axis=1)
            k = np.where((k == first_shape) | (c < support), first_shape + own, k)
            table += np.bincount(l * total + k[row], n, total * total)
            zero = np.zeros(m, np.int8)
            yield pa.RecordBatch.from_arrays([pa.array(zero), b.column("h"), pa.array(c), pa.array(k.astype(np.int16)), b.column("shape")], names=["kind", "h", "c", "k", "shape"])
        at = np.flatnonzero(table)
        none = pa.nulls(len(at), pa.int16())
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(at), np.int8)), pa.array(at), pa.array(table[at].astype(np.int64)), none, none.cast(pa.int8())], names=["kind", "h", "c", "k", "shape"])

    seen = texts.mapInArrow(contexts, "h long, shape tinyint, l smallint, n long").repartition("h")
    seen = seen.groupBy("h", "shape", "l").agg(F.sum("n").alias("n")).groupBy("h", "shape").agg(F.collect_list(F.struct("l", "n")).alias("contexts"))
    return seen.mapInArrow(choose, "kind tinyint, h long, c long, k smallint, shape tinyint")


def fit_brown(train: DataFrame, head: int = HEAD, words: int | None = None, classes: int | None = None, rounds: int = ROUNDS, support: int = SUPPORT) -> tuple[BrownModel, DataFrame, int, int]:
    """The model, the vocabulary table (h, c, k, shape) of words that were not exchanged, training tokens and types. train: one binary column."""
    counts = runtime.materialise(word_counts(train), "counts")
    n_types, n_tokens = counts.agg(F.count(F.lit(1)), F.coalesce(F.sum("c"), F.lit(0))).first()
    seen = counts.where("shape >= 0")
    n_words = words or exchanged_words(max(0, n_types - 1))
    top = seen.orderBy(F.desc("c"), "h").limit(max(head, n_words)).toArrow()
    h, c = (top.column(x).to_numpy() for x in ("h", "c"))
    order = np.lexsort((h, -c))
    h, c = h[order].view(np.uint64), c[order]
    n_words = min(n_words, len(h))
    number = np.argsort(h[:n_words]).astype(np.int64)
    chosen = h[:n_words][number]
    pairs = runtime.materialise(pair_counts(train, chosen, number), "pairs")
    n_classes = classes or class_count(n_words)
    cls, flow = exchange_clusters(pairs, n_words, n_classes, rounds)
    total = len(flow)
    shape = slice(total - SHAPES - 1, total - 1)
    flow[:, shape] = 0  # words that were not exchanged come in by their classes
    vocab = runtime.materialise(join_classes(train, chosen, number, cls, flow, support), "vocabulary")
    cells = vocab.where("kind = 1").groupBy("h").agg(F.sum("c").alias("c")).toArrow()
    flow.ravel()[cells.column("h").to_numpy()] += cells.column("c").to_numpy()
    vocab = vocab.where("kind = 0").select("h", "c", "k", "shape")
    types = np.bincount(cls[:n_words], minlength=total).astype(float)
    for r in vocab.groupBy("k").count().collect():
        types[r["k"]] += r["count"]
    ends = float(flow[:, -1].sum())
    types[-1] = 1 if ends else 0
    # the head: exchanged words by their class, the rest of it as the vocabulary has it, and the end
    wanted = train.sparkSession.createDataFrame([(int(x),) for x in h[n_words:].view(np.int64)], "h long")
    found = vocab.join(F.broadcast(wanted), "h").select("h", "k").toArrow()
    known = dict(zip(found.column("h").to_pylist(), found.column("k").to_pylist(), strict=True))
    k = np.r_[cls[:n_words], np.array([known[x] for x in h[n_words:].view(np.int64).tolist()], np.int64)]
    if ends:
        h, c, k = np.r_[h, _END], np.r_[c, int(ends)], np.r_[k, total - 1]
    sort = np.argsort(h)
    return BrownModel(h[sort], c[sort], k[sort].astype(np.int64), chosen, number, cls, flow, types), vocab, n_tokens, n_types


def score_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", held_out: tuple[int, int] = (7, 2), **options) -> DataFrame:
    """Train outside the held-out fold, score every text: tokens, known tokens, base and model log10 probability."""
    spark = docs.sparkSession
    runtime.bound_batches(spark)
    train = docs.where(~runtime.in_fold(id_col, *held_out)).select(F.col(text_col).cast("binary").alias("text"))
    fitted, vocab, n_tokens, n_types = fit_brown(train, **options)
    model = spark.sparkContext.broadcast(fitted)

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                n, known, logs, part, doc, rest, prior, times = model.value.walk(buf, off)
                words_ = pa.StructArray.from_arrays([pa.array(rest.view(np.int64)), pa.array(prior.astype(np.int16)), pa.array(times.astype(np.int32))], ["h", "l", "times"])
                yield pa.RecordBatch.from_arrays(
                    [b.column("row")[i:j], b.column("doc_id")[i:j], pa.array(n), pa.array(known), pa.array(logs), pa.array(part), tv.ragged(words_, np.bincount(doc, minlength=j - i))],
                    names=["row", "doc_id", "n", "known", "logs", "part", "others"],
                )

    slim = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    others = "array<struct<h:long,l:smallint,times:int>>"
    walked = runtime.materialise(slim.mapInArrow(run, f"row long, doc_id {slim.schema['doc_id'].dataType.simpleString()}, n long, known long, logs double, part double, others {others}"), "walked")
    total = len(fitted.price)
    # a row a pair of classes: about 4 * sqrt(types) rows
    prices = spark.createDataFrame([(i, float(x)) for i, x in enumerate(fitted.price.ravel())], "cell int, price double")
    mine, plain = (F.broadcast(prices.select(F.col("cell").alias(f"{n}_cell"), F.col("price").alias(n))) for n in ("mine", "plain"))
    events = walked.select("row", F.explode("others").alias("o")).select("row", "o.h", "o.l", "o.times").join(vocab, "h")
    cell = lambda k: (F.col("l").cast("int") * total + k).cast("int")
    events = events.withColumn("mine_cell", cell(F.col("k"))).withColumn("plain_cell", cell(F.col("shape") + F.lit(total - SHAPES - 1)))
    events = events.join(mine, "mine_cell").join(plain, "plain_cell")
    tail = events.groupBy("row").agg(
        F.sum("times").alias("tail_known"), F.sum(F.col("times") * F.log10(F.col("c") + 1.0)).alias("tail_logs"), F.sum(F.col("times") * (F.col("mine") - F.col("plain"))).alias("tail_part")
    )
    both = walked.drop("others").join(tail, "row", "left").fillna({"tail_known": 0, "tail_logs": 0.0, "tail_part": 0.0})
    logs = F.col("logs") + F.col("tail_logs")
    room = float(np.log10(n_tokens + n_types + 1))
    return both.select(
        "doc_id", F.col("n").alias("n_tokens"), (F.col("known") + F.col("tail_known")).alias("n_known"), F.lit(n_tokens).cast("long").alias("train_tokens"),
        (logs - F.col("n") * F.lit(room)).alias("base_score"), (logs + F.col("part") + F.col("tail_part")).alias("score"),
    )
