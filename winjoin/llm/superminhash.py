"""Near-duplicate detection with SuperMinHash signatures.

A document's set holds the hashes of its distinct k-word shingles (fewer words: the whole sequence).
Every element walks one random permutation of the m registers; at step j it offers rank j + u to the
register it meets. Ranks of one element are thus correlated across registers, which lowers the variance
of the similarity estimate, and an element stops once j exceeds the largest register of its document.
All elements of a piece walk in step, so a step is a few array operations.

Plan: (1) one pass over the texts gives set size, a digest of the set, the signature and its bands.
(2) Documents with equal sets form a class, whose smallest id stands for it: copies are never paired.
(3) In every band bucket each member is paired with the bucket's smallest id, so a bucket of n members
gives n pairs. (4) Pairs whose signatures can't belong to linked sets go; the others are confirmed on
the full sets. (5) Confirmed links give components. Members of buckets that hold several components
afterwards are paired across components by an exact rare-item prefix join and confirmed the same way,
so no link between different sets in one bucket is lost; a group of near copies is one component by then.
With r registers a band and b bands, a pair at similarity s escapes with probability (1 - s**r)**b. `banding`
takes the longest bands that keep this under one in a million at the threshold: 25 bands of 5 registers at 0.85
(4e-7), 32 of 4 at 0.8 (5e-8).

Defined cases: null and empty texts have an empty set, are linked with nothing and stand alone; rows
repeated under one id share its result; a row with a null id has a null component and is kept; an empty
table gives an empty result; other columns are ignored by the report.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv
from .components import connected_components

REGISTERS, ESCAPE = 128, 1e-6
#: Members beyond which a band bucket's rows stay where they are and its own row is broadcast.
HOT = 1_000
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def banding(percent: int, m: int = REGISTERS, escape: float = ESCAPE) -> tuple[int, int]:
    """Registers a band and number of bands: the longest bands that a pair at the threshold escapes with at most this probability."""
    fits = [r for r in range(1, m + 1) if (1 - (percent / 100) ** r) ** (m // r) <= escape]
    rows = max(fits, default=1)
    return rows, m // rows


def shingle_sets(w: tv.Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, sorted by (text, hash): text index, hash."""
    at, h = tv.grams(w, k)
    doc = w.doc[at]
    few = np.flatnonzero((w.counts > 0) & (w.counts < k))
    if len(few):
        short = np.empty(len(few), np.uint64)
        for n, d in enumerate(few.tolist()):
            x = np.full(1, np.uint64(w.counts[d]))
            for v in w.hash[w.first[d] : w.first[d + 1]]:
                x = tv.mix(x * tv._STEP + v)
            short[n] = x[0]
        doc, h = np.r_[doc, few], np.r_[h, short]
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.r_[True, (doc[1:] != doc[:-1]) | (h[1:] != h[:-1])] if len(h) else np.zeros(0, bool)
    return doc[new], h[new]


def _draw(seed: np.ndarray, j: int) -> tuple[np.ndarray, np.ndarray]:
    """Uniform in [0, 1) and 32 more random bits for step j of each element."""
    with np.errstate(over="ignore"):
        a = tv.mix(seed + _GOLD * np.uint64(2 * j + 1))
        b = tv.mix(seed + _GOLD * np.uint64(2 * j + 2))
    return (a >> np.uint64(11)).astype(np.float64) * 2.0**-53, b >> np.uint64(32)


def superminhash(doc: np.ndarray, element: np.ndarray, n_docs: int, m: int = REGISTERS) -> np.ndarray:
    """Signatures (n_docs, m) of the sets given as (text index, element hash); an empty set has inf."""
    sig = np.full((n_docs, m), np.inf)
    if not len(doc):
        return sig
    flat = sig.reshape(-1)
    rank, bits = _draw(element, 0)
    first = ((bits * np.uint64(m)) >> np.uint64(32)).astype(np.int64)
    np.minimum.at(flat, doc * m + first, rank)
    open_docs = sig.max(axis=1) > 1
    live = np.flatnonzero(open_docs[doc])
    if not len(live):
        return sig
    seed, own, first = element[live], doc[live], first[live]
    perm = np.tile(np.arange(m, dtype=np.uint16), (len(live), 1))
    row = np.arange(len(live))
    perm[row, first] = 0
    perm[row, 0] = first
    for j in range(1, m):
        rank, bits = _draw(seed, j)
        k = j + ((bits * np.uint64(m - j)) >> np.uint64(32)).astype(np.int64)
        register = perm[row, k].astype(np.int64)
        perm[row, k] = perm[row, j]
        perm[row, j] = register
        np.minimum.at(flat, own * m + register, rank + j)
        here = np.unique(own)
        still = here[sig[here].max(axis=1) > j + 1]
        if len(still) < len(here):
            open_docs[:] = False
            open_docs[still] = True
            keep = np.flatnonzero(open_docs[own])
            if not len(keep):
                break
            seed, own, perm, row = seed[keep], own[keep], perm[keep], np.arange(len(keep))
    return sig


def _set_digest(doc: np.ndarray, h: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit sums over each set: equal sets agree, others differ for all practical ends."""
    out = []
    for salt in (1, 2):
        total = np.r_[np.uint64(0), np.cumsum(tv.mix(h + np.uint64(int(_GOLD) * salt % 2**64)))]
        at = np.r_[0, np.cumsum(sizes)]
        out.append(total[at[1:]] - total[at[:-1]])
    return out[0], out[1]


def features(docs: DataFrame, id_col: str, text_col: str, k: int, rows: int, bands: int, m: int = REGISTERS) -> DataFrame:
    """doc_id, set size, digest, band keys and 16 bits of each register, in one pass."""

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                doc, h = shingle_sets(tv.words(buf, off), k)
                n = np.bincount(doc, minlength=j - i).astype(np.int64)
                d0, d1 = _set_digest(doc, h, n)
                sig = superminhash(doc, h, j - i, m)
                raw = tv.mix(np.ascontiguousarray(sig).view(np.uint64))
                keys = np.empty((j - i, bands), np.uint64)
                with np.errstate(over="ignore"):
                    for x in range(bands):
                        y = np.full(j - i, np.uint64(x + 1))
                        for c in range(x * rows, (x + 1) * rows):
                            y = tv.mix(y * tv._STEP + raw[:, c])
                        keys[:, x] = y
                full = n > 0
                short = np.ascontiguousarray((raw & np.uint64(0xFFFF)).astype(np.uint16)).view(np.uint8).reshape(j - i, 2 * m)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("doc_id")[i:j], pa.array(n), pa.array(d0.view(np.int64)), pa.array(d1.view(np.int64)),
                        tv.ragged(pa.array(keys[full].view(np.int64).ravel()), np.where(full, bands, 0)),
                        pa.array([x.tobytes() for x in short], pa.binary()),
                    ],
                    names=["doc_id", "n", "d0", "d1", "bands", "sig"],
                )

    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    return slim.mapInArrow(run, "doc_id long, n long, d0 long, d1 long, bands array<long>, sig binary")


def _sets(docs: DataFrame, ids: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    """Full shingle sets of the listed documents."""
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    slim = slim.join(runtime.broadcast_if_small(ids.select(F.col("node").alias("doc_id"))), "doc_id", "left_semi")

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                doc, h = shingle_sets(tv.words(buf, off), k)
                yield pa.RecordBatch.from_arrays([b.column("doc_id")[i:j], tv.ragged(pa.array(h.view(np.int64)), np.bincount(doc, minlength=j - i))], names=["node", "items"])

    return slim.mapInArrow(run, "node long, items array<long>")


def _agreeing(m: int):
    """How many registers of two signatures agree: a count over packed 16-bit values."""

    def run(batches):
        for b in batches:
            x, y = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint16).reshape(b.num_rows, m) for c in ("sig_a", "sig_b"))
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array((x == y).sum(axis=1).astype(np.int32))], names=["a", "b", "agree"])

    return run


def _confirmed(pairs: DataFrame, reps: DataFrame, sets: DataFrame, percent: int, m: int) -> DataFrame:
    """The pairs (a, b) whose full sets have 100 * intersection >= percent * union, written out."""
    info = reps.select("node", "n", "sig")
    p = pairs.join(info.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sig_a")), "a").join(info.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sig_b")), "b")
    p = p.where(100 * F.least("na", "nb") >= percent * F.greatest("na", "nb")).select("a", "b", "sig_a", "sig_b")
    p = p.mapInArrow(_agreeing(m), "a long, b long, agree int")
    # six standard deviations under the threshold: a linked pair falls below once in 1e9
    s = percent / 100
    p = p.where(F.col("agree") >= int(m * (s - 6 * (s * (1 - s) / m) ** 0.5))).select("a", "b")
    p = p.join(sets.select(F.col("node").alias("a"), F.col("items").alias("xa")), "a").join(sets.select(F.col("node").alias("b"), F.col("items").alias("xb")), "b")
    both = F.size(F.array_intersect("xa", "xb"))
    return runtime.materialise(p.where(100 * both >= percent * (F.size("xa") + F.size("xb") - both)).select("a", "b"), "links")


def _across(rest: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different components that may still be linked, by an exact rare-item prefix join.

    Items are put in one order: first those under a single label, then by rising frequency. If the first
    item that two sets share stands at places i and j, they share at most min(na - i, nb - j) items, so
    only rare items near the front of both sets are joined. Edited copies of one text have their own edits
    there and are not paired with each other."""
    nodes = rest.select("node", "label", "n").distinct()
    items = runtime.materialise(sets.join(nodes, "node").select("node", "label", "n", F.explode("items").alias("item")), "items")
    common = items.groupBy("item").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("df")).where("lo <> hi").select("item", "df")
    own = Window.partitionBy("node")
    place = F.col("n") - F.count(F.lit(1)).over(own) + F.row_number().over(own.orderBy("df", "item")) - 1
    front = items.join(common, "item").withColumn("place", place).where(100 * (F.col("n") - F.col("place")) >= percent * F.col("n"))
    front = runtime.materialise(front.select("item", "node", "label", "n", "place"), "front")
    x, y = (front.select("item", F.col("node").alias(v), F.col("label").alias(f"l{v}"), F.col("n").alias(f"n{v}"), F.col("place").alias(f"p{v}")) for v in "ab")
    most = F.least(F.col("na") - F.col("pa"), F.col("nb") - F.col("pb"))
    can = (100 + percent) * most >= percent * (F.col("na") + F.col("nb"))
    sized = 100 * F.least("na", "nb") >= percent * F.greatest("na", "nb")
    return x.join(y, "item").where((F.col("a") < F.col("b")) & (F.col("la") != F.col("lb")) & sized & can).select("a", "b").distinct()


def _by_key(rows: DataFrame, buckets: DataFrame, how: str = "inner") -> DataFrame:
    """rows joined with buckets (key, members, ...) on key; no task gets all rows of a bucket of more than HOT members.

    Such buckets are at most rows / HOT in number, and broadcast behind the size check. Where they are too many, both
    sides are plain shuffles of written tables, which adaptive execution can split."""
    few = runtime.broadcast_if_small(buckets.where(F.col("members") > HOT).drop("members"))
    rest = rows.join(few.select("key"), "key", "left_anti").join(buckets.where(F.col("members") <= HOT).drop("members"), "key", how)
    return rows.join(few, "key", how).unionByName(rest)


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 3, percent: int = 85, m: int = REGISTERS) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id reachable over links), kept. percent: least similarity to link."""
    rows, bands = banding(percent, m)
    runtime.bound_batches(docs.sparkSession)
    feats = runtime.materialise(features(docs, id_col, text_col, k, rows, bands, m), "features")
    classes = feats.where("n > 0 and doc_id is not null").groupBy("n", "d0", "d1").agg(F.min("doc_id").alias("node"))
    classes = runtime.materialise(classes, "classes")
    reps = feats.join(classes.select("n", "d0", "d1", F.col("node").alias("doc_id")), ["n", "d0", "d1", "doc_id"]).dropDuplicates(["doc_id"])
    reps = runtime.materialise(reps.select(F.col("doc_id").alias("node"), "n", "bands", "sig"), "reps")

    keys = reps.select("node", F.explode("bands").alias("key"))
    pivots = keys.groupBy("key").agg(F.min("node").alias("pivot"), F.count(F.lit(1)).alias("members")).where("members > 1")
    members = runtime.materialise(_by_key(keys, runtime.materialise(pivots, "pivots")), "members")
    ids = runtime.materialise(members.select("node").distinct(), "ids")
    sets = runtime.materialise(_sets(docs, ids, id_col, text_col, k).dropDuplicates(["node"]), "sets")
    info = reps.select("node", "n", "sig").join(runtime.broadcast_if_small(ids), "node", "left_semi")

    star = members.where("node <> pivot").select(F.col("node").alias("a"), F.col("pivot").alias("b")).distinct()
    links = _confirmed(star, info, sets, percent, m)
    comps = connected_components(links)
    marked = members.join(comps, "node", "left").select("key", "node", F.coalesce("label", "node").alias("label"))
    open_keys = marked.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("members")).where("lo <> hi")
    open_keys = runtime.materialise(open_keys.select("key", "members"), "open")
    rest = runtime.materialise(_by_key(marked, open_keys, "left_semi").join(info.select("node", "n"), "node"), "rest")
    tried = star.select(F.col("b").alias("a"), F.col("a").alias("b"))
    across = _across(rest, sets, percent).join(tried, ["a", "b"], "left_anti")
    more = _confirmed(across, info, sets, percent, m)
    if more.limit(1).count():
        comps = connected_components(links.union(more))
    classes = classes.join(comps, "node", "left").select("n", "d0", "d1", F.coalesce("label", "node").alias("class_component"))
    component: Column = F.when(F.col("doc_id").isNotNull(), F.coalesce("class_component", "doc_id"))
    out = feats.select("doc_id", "n", "d0", "d1").join(classes, ["n", "d0", "d1"], "left").withColumn("component_id", component)
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 3, percent: int = 85) -> DataFrame:
    """The documents that stand for their component, with their own columns; repeated ids are kept once."""
    gone = near_duplicates(docs, id_col, text_col, k, percent).where("not kept").select(F.col("doc_id").alias("__gone")).distinct()
    gone = runtime.materialise(gone, "gone")
    out = docs.join(runtime.broadcast_if_small(gone), docs[id_col] == F.col("__gone"), "left_anti")
    repeated = docs.where(F.col(id_col).isNotNull()).groupBy(id_col).count().where("count > 1").limit(1).count()
    return out.where(F.col(id_col).isNull()).unionByName(out.where(F.col(id_col).isNotNull()).dropDuplicates([id_col])) if repeated else out
