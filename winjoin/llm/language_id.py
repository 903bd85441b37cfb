"""Language identification with interpolated Kneser-Ney character models in sorted key arrays.

Texts become runs of lower-cased letters with one space between. For each order the n-grams of all
languages share one sorted array of packed keys; beside it stand the interpolated log probabilities of
every language, so a hit at the highest order needs one search for all languages together. A miss adds
the context's back-off weight and goes one order down. The language of least cross-entropy per character
wins. Rejection is calibrated on sample documents kept out of the counts: the score falls when the gap
to the second language is small for the text's length, or when the cross-entropy lies beyond what
documents of that language show.

Fitting takes at most `per_language` labelled documents a language, in hash order of their ids (a row
without an id isn't fitted on); prediction reads whole texts.

Defined cases: null texts and texts without a letter give `und` with score 0; letters never seen in
training share one symbol; null langs are not learned from; without any labelled document everything is
`und`; ties go to the language that sorts first; repeated rows get equal results; an empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

ORDER, PER_LANGUAGE = 4, 400
_POINTS = 0x110000


def _letters() -> np.ndarray:
    """For each code point, its lower-case letter's code point, or 0."""
    out = np.zeros(_POINTS, np.uint32)
    for c in range(_POINTS):
        s = chr(c)
        if s.isalpha():
            low = s.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


class _Lazy:
    table: np.ndarray | None = None

    @classmethod
    def get(cls) -> np.ndarray:
        if cls.table is None:
            cls.table = _letters()
        return cls.table


def letters(buf: np.ndarray, off: np.ndarray, symbol: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Letters (or their symbols) of all texts, 0 for one space before each word and text: text index, value."""
    points = np.frombuffer(buf.tobytes().decode("utf-8", "replace").encode("utf-32-le", "surrogatepass"), np.uint32)
    head = np.r_[0, np.cumsum((buf & 0xC0) != 0x80)][off]
    doc = np.repeat(np.arange(len(off) - 1), np.diff(head))
    value = (_Lazy.get() if symbol is None else symbol)[points]
    keep = value != 0
    first = keep & ~np.r_[False, keep[:-1] & (doc[1:] == doc[:-1])] if len(keep) else keep
    at = np.flatnonzero(keep)
    gap = first[at].astype(np.int64)
    spot = np.arange(len(at)) + np.cumsum(gap)
    total = len(at) + int(gap.sum())
    out, of = np.zeros(total, np.int64), np.zeros(total, np.int64)
    out[spot], of[spot] = value[at], doc[at]
    lead = spot[gap > 0] - 1
    of[lead] = doc[at[gap > 0]]
    return of, out


def width(letters_: int, order: int) -> tuple[int, int]:
    """Bits of a symbol (a space, every letter, one for letters never seen) and the order that fits 63 bits.

    Every letter of the sample keeps a symbol of its own: up to 32766 letters four symbols fit, beyond that three."""
    bits = max(1, (letters_ + 1).bit_length())
    return bits, min(order, 63 // bits)


def packed(of: np.ndarray, sym: np.ndarray, n: int, bits: int) -> np.ndarray:
    """Key of the n symbols that end at each position; positions before a text count as spaces."""
    key = np.zeros(len(sym), np.int64)
    for back in range(n - 1, -1, -1):
        s = sym if back == 0 else np.r_[np.zeros(min(back, len(sym)), np.int64), np.where(of[back:] == of[:-back], sym[:-back], 0) if len(sym) > back else sym[:0]]
        key = (key << bits) | s
    return key


class KneserNey:
    """All languages' models over one alphabet."""

    def __init__(self, langs: list[str], alphabet: np.ndarray, grams: list[tuple[np.ndarray, np.ndarray]], order: int = ORDER):
        bits, order = width(len(alphabet), order)
        self.langs, self.order, self.bits, self.alphabet = langs, order, bits, alphabet
        n_lang, space = len(langs), len(alphabet) + 2
        mask = lambda n: (1 << (bits * n)) - 1
        counts: list[list[tuple[np.ndarray, np.ndarray]]] = [[] for _ in range(order + 1)]
        for keys, c in grams:
            counts[order].append((keys, c.astype(float)))
            for n in range(order - 1, 0, -1):  # continuation counts: distinct longer n-grams
                low, cont = np.unique(counts[n + 1][-1][0] & mask(n), return_counts=True)
                counts[n].append((low, cont.astype(float)))
        self.keys, self.logp, self.context, self.bow = [np.zeros(0, np.int64)], [np.zeros((n_lang, 0))], [np.zeros(0, np.int64)], [np.zeros((n_lang, 0))]
        below = None
        for n in range(1, order + 1):
            keys = np.unique(np.concatenate([k for k, _ in counts[n]]))
            ctx = np.unique(keys >> bits)
            prob, bow = np.zeros((n_lang, len(keys))), np.ones((n_lang, len(ctx)))
            for i, (k, c) in enumerate(counts[n]):
                if not len(k):
                    continue
                n1, n2 = (c == 1).sum(), (c == 2).sum()
                d = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
                at = np.searchsorted(ctx, k >> bits)
                mass = np.bincount(at, c, len(ctx))
                kinds = np.bincount(at, minlength=len(ctx))
                seen = mass > 0
                bow[i, seen] = d * kinds[seen] / mass[seen]
                prob[i, np.searchsorted(keys, k)] = (c - d) / mass[at]
            lower = np.full((n_lang, len(keys)), 1 / space) if below is None else below[:, np.searchsorted(self.keys[n - 1], keys & mask(n - 1))]
            prob += bow[:, np.searchsorted(ctx, keys >> bits)] * lower
            below = prob
            self.keys.append(keys)
            self.context.append(ctx)
            self.logp.append(np.log(prob).astype(np.float32))
            self.bow.append(np.log(bow).astype(np.float32))
        self.unseen = float(np.log(1 / space))
        self.spread = np.tile([0.0, 1e9], (n_lang, 1))  # mean and deviation of own cross-entropy

    def symbols(self) -> np.ndarray:
        if "_symbols" not in self.__dict__:
            base = _Lazy.get()
            at = tv.lookup(self.alphabet, base.astype(np.int64))
            self._symbols = np.where(base == 0, 0, np.where(at >= 0, at + 1, len(self.alphabet) + 1)).astype(np.int64)
        return self._symbols

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_symbols"}

    def cross_entropy(self, buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of each text, and nats per symbol for each text and language."""
        of, sym = letters(buf, off, self.symbols())
        n_docs = len(off) - 1
        total = np.zeros((len(self.langs), n_docs))
        todo = np.arange(len(sym))
        key = packed(of, sym, self.order, self.bits)
        for n in range(self.order, 0, -1):
            k = key[todo] & ((1 << (self.bits * n)) - 1)
            at = tv.lookup(self.keys[n], k)
            hit = at >= 0
            at, who = at[hit], of[todo[hit]]
            for i in range(len(self.langs)):
                total[i] += np.bincount(who, self.logp[n][i][at], n_docs)
            todo, k = todo[~hit], k[~hit]
            if not len(todo):
                break
            ctx = tv.lookup(self.context[n], k >> self.bits)
            has = ctx >= 0
            for i in range(len(self.langs)):
                total[i] += np.bincount(of[todo[has]], self.bow[n][i][ctx[has]], n_docs)
        total += np.bincount(of[todo], minlength=n_docs) * self.unseen
        n_sym = np.bincount(of, minlength=n_docs)
        return n_sym, (-total / np.maximum(n_sym, 1)).T

    def predict(self, buf: np.ndarray, off: np.ndarray) -> tuple[list[str], np.ndarray, np.ndarray]:
        n, ce = self.cross_entropy(buf, off)
        best = ce.argmin(axis=1)
        least = ce[np.arange(len(n)), best]
        odds = np.exp(-np.minimum((ce - least[:, None]) * np.minimum(n, 400)[:, None], 700)).sum(axis=1)
        mean, dev = self.spread[best].T
        beyond = np.maximum(0, (least - mean) / dev - 3)
        score = np.where(n > 0, np.exp(-0.25 * beyond) / odds, 0.0)
        return [self.langs[b] if c else "und" for b, c in zip(best.tolist(), n.tolist(), strict=True)], score, n


def lowest_hashes(known: DataFrame, per_language: int) -> DataFrame:
    """The `per_language` ids of lowest hash in each language, as id, lang, rank.

    A language of n rows first keeps the hashes below 8 * per_language / n of their range, so the ranking
    sorts a few thousand rows a language whatever n is. Rows of a repeated id count once in the ranking; where
    most rows repeat ids, a language may get fewer."""
    sizes = runtime.broadcast_if_small(runtime.materialise(known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")), "sizes"))
    place = (F.xxhash64("id").cast("double") + F.lit(2.0**63)) / F.lit(2.0**64)
    low = known.join(sizes, "lang").where(place * F.col("n") < 8 * per_language).select("id", "lang").distinct()
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("id"), "id"))
    return low.withColumn("rank", rank).where(F.col("rank") <= per_language)


def fit_language_models(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", held_out: tuple[int, int] = (5, 0), order: int = ORDER, per_language: int = PER_LANGUAGE) -> KneserNey | None:
    """Counts on executors over a bounded sample; the driver gets the n-gram counts of that sample only."""
    runtime.bound_batches(docs.sparkSession)
    known = docs.where(F.col(id_col).isNotNull() & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & ~runtime.in_fold(id_col, *held_out))
    known = known.select(F.col(id_col).cast("string").alias("id"), F.col(lang_col).cast("string").alias("lang"))
    picked = runtime.materialise(lowest_hashes(known, per_language), "picked")
    texts = docs.select(F.col(id_col).cast("string").alias("id"), F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("binary").alias("text"))
    sample = runtime.materialise(texts.join(F.broadcast(picked), ["id", "lang"]), "sample")

    def points(batches):
        for b in batches:
            for _, _, buf, off in tv.pieces(b.column("text")):
                v, c = np.unique(letters(buf, off)[1], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(c)], names=["point", "c"])

    seen = sample.select("text").mapInArrow(points, "point long, c long").where("point > 0").groupBy("point").agg(F.sum("c").alias("c")).collect()  # at most as many rows as there are letters
    if not seen:
        return None
    alphabet = np.array(sorted(r["point"] for r in seen), np.int64)
    bits, order = width(len(alphabet), order)
    shared = docs.sparkSession.sparkContext.broadcast(alphabet)

    def counts(batches):
        own = KneserNey.__new__(KneserNey)
        own.alphabet = shared.value
        table = own.symbols()
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                of, sym = letters(buf, off, table)
                langs, code = np.unique(np.array(b.column("lang")[i:j].to_pylist(), object).astype(str), return_inverse=True)
                key = packed(of, sym, order, bits)
                for n, lang in enumerate(langs):
                    v, c = np.unique(key[code[of] == n], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(v), pa.string()), pa.array(v), pa.array(c)], names=["lang", "gram", "c"])

    kept_out = F.col("rank") % 5 == 0
    table = sample.where(~kept_out).select("lang", "text").mapInArrow(counts, "lang string, gram long, c long").groupBy("lang", "gram").agg(F.sum("c").alias("c")).toArrow().sort_by([("lang", "ascending"), ("gram", "ascending")])
    lang = np.array(table.column("lang").to_pylist(), object)
    langs = sorted(set(lang.tolist()))
    gram, c = table.column("gram").to_numpy(), table.column("c").to_numpy()
    if not langs:
        return None
    model = KneserNey(langs, alphabet, [(gram[lang == x], c[lang == x]) for x in langs], order)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def calibrate(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                n, ce = held.value.cross_entropy(buf, off)
                at = np.array([held.value.langs.index(x) if x in held.value.langs else -1 for x in b.column("lang")[i:j].to_pylist()])
                ok = (n > 20) & (at >= 0)
                yield pa.RecordBatch.from_arrays([pa.array(at[ok]), pa.array(ce[ok, at[ok]])], names=["lang", "ce"])

    for r in sample.where(kept_out).select("lang", "text").mapInArrow(calibrate, "lang long, ce double").groupBy("lang").agg(F.median("ce").alias("m"), F.stddev("ce").alias("s"), F.count(F.lit(1)).alias("n")).collect():
        if r["n"] >= 5:
            model.spread[r["lang"]] = r["m"], max(r["s"] or 0, 0.02)
    return model


def identify_language(docs: DataFrame, model: KneserNey | None, id_col: str = "doc_id", text_col: str = "text", reject: float = 0.5) -> DataFrame:
    """doc_id, lang_pred, score, accepted (score reaches the rejection level), n_letters."""
    slim = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                lang, score, n = shared.value.predict(buf, off) if shared.value else (["und"] * (j - i), np.zeros(j - i), np.zeros(j - i, np.int64))
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j], pa.array(lang, pa.string()), pa.array(score), pa.array(score >= reject), pa.array(n.astype(np.int64))], names=["doc_id", "lang_pred", "score", "accepted", "n_symbols"])

    return slim.mapInArrow(run, f"doc_id {slim.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double, accepted boolean, n_symbols long")
