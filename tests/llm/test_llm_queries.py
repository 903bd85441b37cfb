"""Queries against DuckDB SQL or brute force on a small table."""

import collections
import math
import re
import zlib

import numpy as np
import pytest
from conftest import rows
from pyspark.sql import Window
from pyspark.sql import functions as F

from winjoin.llm import language_id, superminhash
from winjoin.llm import queries as llm

ASCII = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def spaced(t):
    return re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(ASCII))


def alnum(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(ASCII))


def crc(i, m):
    return zlib.crc32(str(i).encode()) % m


@pytest.fixture(scope="module")
def docs(con):
    return dict(con.sql("SELECT doc_id, text FROM documents").fetchall())


@pytest.mark.parametrize("name", list(llm.ORACLES))
def test_equals_sql(spark, con, sf, name):
    assert rows(llm.QUERIES[name](spark, sf).toPandas()) == rows(con.sql(llm.ORACLES[name]).df())


@pytest.mark.parametrize("small", [True, False])
def test_near_duplicates_of_hot_buckets(spark, con, sf, monkeypatch, small):
    """Band buckets that count as hot give the same links, whether their rows are few enough for a broadcast or not."""
    monkeypatch.setattr(superminhash, "HOT", 2)
    if not small:
        monkeypatch.setattr(superminhash.runtime, "broadcast_if_small", lambda df, rows=0: df)
    assert rows(llm.op9_superminhash(spark, sf).toPandas()) == rows(con.sql(llm.OP9_SQL).df())


def test_repeated_passages(spark, sf, docs):
    got = llm.op1_collinear_chains(spark, sf).toPandas()
    tok = {d: spaced(t) for d, t in docs.items()}
    own = collections.defaultdict(set)
    for d, w in tok.items():
        for i in range(len(w) - 50):
            own[tuple(w[i : i + 51])].add(d)
    copies = {d for s in own.values() if len(s) > 1 for d in s if d != min(s)}
    assert copies <= set(got.doc_id)
    assert {d for s in own.values() if len(s) > 1 for d in s} <= set(got.doc_id) | set(got.other_id)
    for r in got.itertuples():
        assert r.other_id < r.doc_id and r.to_word - r.from_word >= 50 and r.similarity >= 0.8
        shared = collections.Counter(tok[r.doc_id][r.from_word : r.to_word]) & collections.Counter(tok[r.other_id][r.other_from : r.other_to])
        assert sum(shared.values()) >= 0.75 * (r.to_word - r.from_word)


def test_quality_on_held_out(spark, con):
    got = llm.op2_attention_mil(spark, "/root/testdata/sf0.01").toPandas()
    import duckdb

    truth = dict(duckdb.sql("SELECT doc_id, quality FROM '/root/testdata/sf0.01/labels.parquet'").fetchall())
    held = got[got.held_out & got.doc_id.isin(truth)]
    assert len(got) == 1000 and (held.predicted == held.doc_id.map(truth)).mean() > 0.95
    assert got.score.between(0, 1).all()


def test_language_sample_is_the_lowest_hashes(spark):
    """The pre-limited ranking picks what a plain ranking of all rows picks, at sizes below and above the limit."""
    known = spark.range(60_000).selectExpr("cast(id as string) AS id", "CASE WHEN id % 3 = 0 THEN 'rare' || (id % 600) ELSE 'hot' END AS lang")
    known = known.union(known.where("id < '2'"))  # repeated rows
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("id"), "id"))
    want = {tuple(r) for r in known.distinct().withColumn("rank", rank).where("rank <= 150").collect()}
    got = [tuple(r) for r in language_id.lowest_hashes(known, 150).select("id", "lang", "rank").collect()]
    assert len(got) == len(want) and set(got) == want


def test_language_on_held_out(spark):
    import duckdb

    got = llm.op3_kneser_ney_langid(spark, "/root/testdata/sf0.01").toPandas()
    truth = dict(duckdb.sql("SELECT doc_id, lang FROM '/root/testdata/sf0.01/documents.parquet'").fetchall())
    held = got[got.held_out]
    assert (held.lang_pred == held.doc_id.map(truth)).mean() > 0.95
    assert all(crc(i, 5) == 0 for i in held.doc_id)


def test_neighbours_recall(spark, con, sf):
    got = llm.op4_ivfpq(spark, sf).toPandas()
    r = con.sql("SELECT vec_id, embedding FROM embeddings ORDER BY vec_id").fetchall()
    ids, x = np.array([a for a, _ in r]), np.array([b for _, b in r], float)
    hit = total = 0
    for q in np.flatnonzero(ids % 20 == 0):
        s = (x * x[q]).sum(axis=1)
        s[q] = -np.inf
        top = ids[np.argsort(-s, kind="stable")[:20]]
        mine = got[got.query_id == ids[q]].sort_values("rank")
        hit += len(set(top) & set(mine.vec_id))
        total += 20
        score = dict(zip(ids, s, strict=True))
        assert np.allclose(mine.score, [score[v] for v in mine.vec_id], rtol=0, atol=1e-12) and list(mine["rank"]) == list(range(1, 21))
    assert hit / total >= 0.95


def test_page_text(spark, con, sf):
    import html

    got = dict(llm.op6_max_subsequence(spark, sf).select("page_id", "text").collect())
    for page, h in con.sql("SELECT page_id, html FROM pages").fetchall():
        body = re.search(r"<article>(.*?)</article>", h, re.S)[1]
        blocks = re.sub(r"</?(h1|p|br)[^>]*>", "\0", re.sub(r"</?b>", "", body)).split("\0")
        assert got[page] == "\n".join(b for b in (" ".join(html.unescape(x).split()) for x in blocks) if b)


def test_mix_targets(spark, sf):
    got = llm.op7_curriculum_mix(spark, sf).toPandas()
    import pyarrow.parquet as pq

    source = pq.read_table(f"{sf}/documents.parquet").to_pandas().set_index("doc_id").source
    per = got.assign(source=got.doc_id.map(source)).groupby("source", dropna=False).agg(taken=("taken", "sum"), target=("target", "first"), size=("source_size", "first"))
    assert (abs(per.taken - per.target) <= 1).all() and (per.target <= 3 * per["size"] + 1e-6).all()
    assert (got.taken <= 3 * got["size"]).all() and abs(per.target.sum() - got["size"].sum()) < 1e-3


def test_license_base(spark, sf, docs):
    got = llm.op8_license_scan(spark, sf).toPandas().set_index("doc_id")
    phrases = {("mit", "license"): "mit", ("apache", "license"): "apache", ("general", "public", "license"): "gpl"}
    for d, t in docs.items():
        w = alnum(t)
        at = sorted((i, lab) for p, lab in phrases.items() for i in range(len(w)) if tuple(w[i : i + len(p)]) == p)
        r = got.loc[d]
        assert (r.n_words, r.n_base, r.base_labels) == (len(w), len(at), ",".join(sorted({x for _, x in at})))
        assert not at or (r.first_word, r.last_word) == (at[0][0], at[-1][0])
        assert set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) | {""} and 0 <= r.score <= 1


def test_language_model_base(spark, sf, docs):
    got = llm.op10_brown_classes(spark, sf).toPandas().set_index("doc_id")
    tok = {d: [*spaced(t), None] for d, t in docs.items()}
    c = collections.Counter(w for d, t in tok.items() if crc(d, 7) != 2 for w in t)
    n, v = sum(c.values()), len(c)
    for d, t in tok.items():
        r = got.loc[d]
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(t), sum(c[w] > 0 for w in t), n, crc(d, 7) == 2)
        assert math.isclose(r.base_score, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t), rel_tol=1e-9)
    held = got[got.held_out]
    assert held.score.sum() > held.base_score.sum()


def test_pipeline(spark, sf, con, docs):
    """Every stage's decisions hold on what reaches the end, by brute force."""
    import corpus_pipeline as p

    frames, at = {}, spark.read.parquet(f"{sf}/documents.parquet")
    cols = at.columns
    for name, stage in p.STAGES[:-1]:
        at = p.runtime.materialise(stage(spark, at, sf))
        frames[name] = at.toPandas()
        assert at.columns == cols
    quality = dict(con.sql("SELECT doc_id, quality FROM labels").fetchall())
    kept = set(frames["quality classifier"].doc_id)
    assert sum(quality[d] == (d in kept) for d in quality) / len(quality) > 0.95
    sets = {}
    for d in kept:
        w = spaced(docs[d])
        sets[d] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    parent = {d: d for d in kept}

    def root(d):
        while parent[d] != d:
            d = parent[d]
        return d

    ids = sorted(kept)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    assert set(frames["MinHash near-dedup"].doc_id) == {d for d in kept if root(d) == d}
    after = frames["substring dedup"].set_index("doc_id").text
    assert all(len(t) == n for t, n in zip(after, frames["substring dedup"].n_chars, strict=True))
    bench = [alnum(t) for (t,) in con.sql("SELECT text FROM benchmark").fetchall()]
    windows = {tuple(w[i : i + 13]) for w in bench for i in range(max(1, len(w) - 12)) if w}
    clean = set()
    for d, t in after.items():
        w, hit = alnum(t), set()
        for i in range(len(w)):
            if tuple(w[i : i + 13]) in windows:
                hit |= set(range(i, i + 13))
        if not (hit and 20 * len(hit) >= len(w)):
            clean.add(d)
    assert set(frames["benchmark decontamination"].doc_id) == clean
    mix = p.run(spark, sf).toPandas()
    assert set(mix.doc_id) <= clean and mix.time.is_monotonic_increasing and mix.time.between(0, 1).all()
    total = sum(len(spaced(after[d])) for d in clean)
    assert abs(mix.words.sum() - total) <= 25
