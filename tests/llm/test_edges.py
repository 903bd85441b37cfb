"""Defined results for nulls, empty and long texts, ties, repeated rows, empty tables and extra columns."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from winjoin.llm import brown_lm, curriculum_mix, decontaminate, html_extract, ivfpq, language_id, license_scan, quality_mil, substring_dedup, superminhash
from winjoin.llm.textvec import PIECE_BYTES

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, row long, key string"
LONG = " ".join(f"wort{i}" for i in range(120_000))
PASSAGE = " ".join(f"token{i}" for i in range(70))
DATA = [
    (1, None, None, None, None, None, None, None), (2, "", "en", "a", 0, 1.0, 1, "x"), (3, LONG, "de", "a", len(LONG), 1.0, 2, "y"), (4, LONG, "de", "b", len(LONG), 1.0, 3, "y"),
    (5, "the MIT License and the mit license", "en", None, 10, 0.0, 4, ""), (6, "the MIT License and the mit license", "en", "b", 10, 0.0, 4, ""), (6, "the MIT License and the mit license", "en", "b", 10, 0.0, 4, ""),
    (None, "a b c d e f g", "en", "c", 1, 0.0, 5, ""), (7, "!!! ---", "en", "c", 7, 0.0, 5, ""), (8, "Ünïcödé " + PASSAGE + " tail", "en", "c", 7, 0.0, 5, ""), (9, "other start " + PASSAGE, "en", "c", 7, 0.0, 5, ""),
]
assert len(LONG) > PIECE_BYTES


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(DATA, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df):
    return {r["doc_id"]: r.asDict() for r in df.collect()}


def test_substring(spark, docs, none):
    pairs = {(r["doc_id"], r["other_id"]) for r in substring_dedup.find_repeats(docs).collect()}
    assert pairs == {(4, 3), (9, 8)}
    cut = by_id(substring_dedup.cut_repeats(docs))
    assert 4 not in cut and cut[9]["text"] == "other start" and cut[9]["n_chars"] == 11 and cut[8]["text"] == DATA[9][1] and cut[1]["text"] is None and 2 in cut
    assert substring_dedup.find_repeats(none).count() == 0 and substring_dedup.cut_repeats(none).count() == 0


def test_substring_loops(spark):
    """A word, a pair of words or a line over and over repeats like any other passage."""
    line = "every item in this long line differs from all others that stand in it twice"
    loops = ["spam " * 200, "to and " * 150, (line + " ") * 12]
    data = [(2 * n + side, f"start{n}{side} one{side} two{side} " + t + f"end{n}{side}") for n, t in enumerate(loops) for side in (0, 1)]
    got = substring_dedup.find_repeats(spark.createDataFrame(data, "doc_id long, text string")).collect()
    for n, t in enumerate(loops):
        covered = {w for r in got if (r["doc_id"], r["other_id"]) == (2 * n + 1, 2 * n) for w in range(r["from_word"], r["to_word"])}
        assert len(covered & set(range(3, 3 + len(t.split())))) >= 0.9 * len(t.split())
    assert {(r["doc_id"], r["other_id"]) for r in got} == {(1, 0), (3, 2), (5, 4)}


@pytest.mark.parametrize(("between", "other"), [(60, 60), (70, 70), (100, 100), (150, 150), (80, 0), (0, 150), (60, 100)])
def test_substring_two_passages_close_together(spark, between, other):
    """Two exact passages of 100 words are both found, whatever stands between them in either text."""
    one, two = (" ".join(f"{p}{i}" for i in range(100)) for p in ("one", "two"))
    text = lambda side, n: f"head{side} " + one + " " + " ".join(f"mid{side}x{i}" for i in range(n)) + " " + two + f" tail{side}"
    got = substring_dedup.find_repeats(spark.createDataFrame([(1, text("a", between)), (2, text("b", other))], "doc_id long, text string")).collect()
    covered = {w for r in got for w in range(r["from_word"], r["to_word"])}
    assert {*range(1, 101), *range(101 + other, 201 + other)} <= covered
    assert all((r["doc_id"], r["other_id"]) == (2, 1) and r["similarity"] >= 0.8 for r in got)


@pytest.mark.parametrize("similarity", [0.82, 0.85, 0.9, 0.95])
def test_substring_fuzzy_copies(spark, similarity):
    """Planted copies of 100 words, edited evenly or at random places down to the declared similarity, are found."""
    import random

    r, data, n, count = random.Random(1), [], 100, 40
    for c in range(count):
        words, edits = [f"p{c}w{i}" for i in range(n)], round(n * (1 - similarity))
        at = {i * n // edits + 2 for i in range(edits)} if c % 2 else set(r.sample(range(n), edits))
        copy = [f"new{c}x{i}" if i in at else w for i, w in enumerate(words)]
        data += [(2 * c + side, " ".join([f"pre{c}s{side}n{i}" for i in range(30)] + t + [f"post{c}s{side}n{i}" for i in range(30)])) for side, t in enumerate((words, copy))]
    got = substring_dedup.find_repeats(spark.createDataFrame(data, "doc_id long, text string")).collect()
    assert all(x["doc_id"] == x["other_id"] + 1 and x["similarity"] >= 0.8 for x in got)
    assert len({x["doc_id"] for x in got}) >= 0.95 * count


def test_substring_pieces_held_before(spark):
    """Two documents hold a passage of which six older ones hold a piece each, so that its seeds have six first holders."""
    data, trials = [], 20
    for t in range(trials):
        words = [f"t{t}w{i}" for i in range(60)]
        for n in range(6):
            data.append((100 * t + n, " ".join([f"o{t}n{n}x{i}" for i in range(50)] + words[n * 9 : n * 9 + 16])))
        data += [(100 * t + 10 + side, " ".join([f"a{t}s{side}x{i}" for i in range(20)] + words + [f"b{t}s{side}x{i}" for i in range(20)])) for side in (0, 1)]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    for hot in (substring_dedup.HOT, 2):  # holders in one bucket, or in several
        got = {(r["doc_id"], r["other_id"]) for r in substring_dedup.find_repeats(docs, hot=hot).collect() if r["to_word"] - r["from_word"] >= 58}
        want = {(100 * t + 11, 100 * t + 10) for t in range(trials)}
        assert len(got & want) == trials if hot > 2 else got <= want


def between_pieces(trials=20):
    """Two documents (10, 30) hold a passage; six before both and six between them hold a piece each."""
    data = []
    for t in range(trials):
        words = [f"t{t}w{i}" for i in range(60)]
        for n in range(6):
            data += [(100 * t + 20 * side + n, " ".join([f"o{t}n{n}s{side}x{i}" for i in range(50)] + words[n * 9 : n * 9 + 16])) for side in (0, 1)]
        data += [(100 * t + d, " ".join([f"a{t}s{d}x{i}" for i in range(20)] + words + [f"b{t}s{d}x{i}" for i in range(20)])) for d in (10, 30)]
    return data


def test_substring_holder_in_between(spark):
    """A passage is found where its only other holder is neither the first nor the last one before for any of its seeds."""
    docs, trials = spark.createDataFrame(between_pieces(), "doc_id long, text string"), 20
    for hot in (substring_dedup.HOT, 2):
        got = {(r["doc_id"], r["other_id"]) for r in substring_dedup.find_repeats(docs, hot=hot).collect() if r["to_word"] - r["from_word"] >= 58}
        assert got == {(100 * t + 30, 100 * t + 10) for t in range(trials)}


def test_cut_of_a_holder_in_between(spark):
    """The pipeline's stage cuts a passage whose only whole holder is neither the first nor the last one before for its seeds."""
    import corpus_pipeline

    data = between_pieces(4)
    cut = by_id(corpus_pipeline.repeated_passages(spark, spark.createDataFrame(data, "doc_id long, text string"), ""))
    for doc, text in data:
        words = text.split()
        assert cut[doc]["text"].split() == (words[:20] + words[80:] if doc % 100 == 30 else words)


def test_substring_place_in_between(spark):
    """A passage is found where its holder holds pieces of it before and behind, too."""
    words = [f"w{i}" for i in range(60)]
    pieces = lambda side: [w for n in range(6) for w in [*words[n * 9 : n * 9 + 16], *(f"s{side}n{n}x{i}" for i in range(70))]]
    one = [*pieces(0), *words, *(f"m{i}" for i in range(70)), *pieces(1)]
    two = [*(f"p{i}" for i in range(20)), *words, *(f"q{i}" for i in range(20))]
    three = [*(f"u{i}" for i in range(50)), *words[:16], *(f"v{i}" for i in range(50))]
    got = substring_dedup.find_repeats(spark.createDataFrame([(1, " ".join(one)), (2, " ".join(three)), (3, " ".join(two))], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["other_id"], r["from_word"], r["to_word"]) for r in got} == {(3, 1, 20, 80)}


def test_substring_hot_passage(spark):
    """A passage that many documents hold is found in each of them, whether its holders share a bucket or not."""
    data = [(d, " ".join([f"d{d}x{i}" for i in range(12)] + [f"p{i}" for i in range(55)] + [f"e{d}x{i}" for i in range(12)])) for d in range(60)]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    for hot in (substring_dedup.HOT, 7):
        got = substring_dedup.find_repeats(docs, hot=hot).collect()
        assert {r["doc_id"] for r in got} == set(range(1, 60)) and all(r["other_id"] < r["doc_id"] and r["to_word"] - r["from_word"] == 55 for r in got)
        assert {r["doc_id"] for r in got if r["other_id"] == 0} == set(range(1, 60))


def test_substring_rows_follow_the_holders(spark):
    """A sentence that half of a passage's holders have before it is found for each of them, without a row for every two."""
    rng = np.random.default_rng(31)
    word = lambda n: [f"w{v}" for v in rng.integers(0, 1 << 40, n)]
    passage, sentence = word(60), word(9)
    data = [(i, " ".join([*word(30), *(sentence if i % 2 else []), *passage, *word(30)])) for i in range(60)]
    got = substring_dedup.find_repeats(spark.createDataFrame(data, "doc_id long, text string")).collect()
    assert len(got) <= 4 * len(data)
    for i in range(1, 60):
        spans = [(r["from_word"], r["to_word"]) for r in got if r["doc_id"] == i]
        assert min(a for a, _ in spans) <= (39 if i == 1 else 30) and max(b for _, b in spans) >= (99 if i % 2 else 90)


def test_substring_pairs_of_a_common_line(spark, monkeypatch):
    """The holders of a line don't meet each other, but two of them that share a passage around it do."""
    rng = np.random.default_rng(37)
    word = lambda n: [f"w{v}" for v in rng.integers(0, 1 << 40, n)]
    line, n = word(20), 160
    data = [[*word(60), *line, *word(60)] for _ in range(n)]
    data[90][40:60] = data[70][40:60]  # exact words before the line
    for d, e in ((100, 80), (110, 85)):  # the line's words, and then five for each that differs; or on both sides of it
        data[d][80:120] = [w if i % 6 else f"x{d}n{i}" for i, w in enumerate(data[e][80:120])]
    for side in (slice(43, 60), slice(80, 97)):
        data[110][side] = data[85][side]
    data[130][81:] = data[120][80:139]  # a word more between line and the rest
    data[130][40:60] = data[120][40:60]
    made, write = {}, substring_dedup.runtime.materialise
    monkeypatch.setattr(substring_dedup.runtime, "materialise", lambda df, name="table": made.setdefault(name, []).append(t := write(df, name)) or t)
    got = substring_dedup.find_repeats(spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(data)], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["other_id"]) for r in got} == {(100, 80), (110, 85), (130, 120)}
    assert made["pairs"][-1].count() <= 2 * n  # 12720 when all meet


def test_substring_keys_of_one_line_meet_once(spark, monkeypatch):
    """Two holders of a line meet once for the line, not once for each of its seed pairs; a passage around it is found."""
    rng = np.random.default_rng(41)
    word = lambda n: [f"w{v}" for v in rng.integers(0, 1 << 40, n)]
    line, n, made = word(30), 12, []
    data = [[*word(60), *line, *word(60)] for _ in range(n)]
    data[9][90:120] = data[6][90:120]
    matches = substring_dedup._Unmet._matches
    monkeypatch.setattr(substring_dedup._Unmet, "_matches", lambda self, met: made.append(met.count()) or matches(self, met))
    got = substring_dedup.find_repeats(spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(data)], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["other_id"]) for r in got} == {(9, 6)}
    assert made[1] <= 3 * n * (n - 1) // 2  # a line of 30 words has dozens of seed pairs


def test_substring_loop_makes_a_key_once(spark, monkeypatch):
    """A text that says one line over and over holds each key in a row, with all its places."""
    made, write = {}, substring_dedup.runtime.materialise
    monkeypatch.setattr(substring_dedup.runtime, "materialise", lambda df, name="table": made.setdefault(name, []).append(t := write(df, name)) or t)
    line = " ".join(f"x{i}" for i in range(70))
    text = lambda side: " ".join(f"{line} " + " ".join(f"s{side}n{n}y{i}" for i in range(60)) for n in range(20))
    head = " ".join(f"x{i}" for i in range(30))
    got = substring_dedup.find_repeats(spark.createDataFrame([(0, head), (1, text(1)), (2, text(2)), (3, head + " end " * 30)], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["other_id"]) for r in got} >= {(2, 1)}
    rows = made["holders"][-1]
    assert rows.count() == rows.select("key", "doc_id").distinct().count()


def crossing(n=40):
    """Texts with a line that all hold and passages that two or three hold."""
    rng = np.random.default_rng(43)
    word = lambda n: [f"w{v}" for v in rng.integers(0, 1 << 40, n)]
    line, passages = word(20), [word(70) for _ in range(12)]
    return [(i, " ".join([*word(30), *line, *word(30), *passages[i % 12][: 70 - i // 12], *word(20), *(passages[(i + 5) % 12] if i % 3 else [])])) for i in range(n)]


def test_substring_keeps_no_spent_tables(spark, monkeypatch):
    """Tables that nothing reads any more leave the disk while the search goes on; the result stays."""
    made, write = {}, substring_dedup.runtime.materialise
    monkeypatch.setattr(substring_dedup.runtime, "materialise", lambda df, name="table": made.setdefault(name, []).append((t := write(df, name), t.inputFiles())) or t)
    found = substring_dedup.find_repeats(spark.createDataFrame(crossing(), "doc_id long, text string"))
    assert found.count() > 40
    for name in ("shared", "places", "lists", "chains", "stretches", "keys", "kin", "hot"):
        paths = {f.rsplit("/", 1)[0] for _, files in made[name] for f in files}
        assert paths and not any(spark.read.parquet(p).count() for p in paths), name


def test_substring_in_slices(spark, monkeypatch):
    """Broadcasts of two rows at a time, texts never shuffled, and matches of few pairs at a time give the same rows."""
    docs = spark.createDataFrame(crossing(16), "doc_id long, text string")
    key = lambda df: sorted(tuple(r) for r in df.collect())
    cut = key(substring_dedup.cut_repeats(docs))
    plans, write = {}, substring_dedup.runtime.materialise
    monkeypatch.setattr(substring_dedup.runtime, "materialise", lambda df, name="table": plans.setdefault(name, []).append(df._jdf.queryExecution().optimizedPlan().toString()) or write(df, name))
    monkeypatch.setattr(substring_dedup.runtime, "BROADCAST_ROWS", 15)
    monkeypatch.setattr(substring_dedup, "AT_A_TIME", 700, raising=False)
    monkeypatch.setattr(substring_dedup, "PART", 0, raising=False)
    assert key(substring_dedup.cut_repeats(docs)) == cut and len(plans["cut"]) > 1
    assert len(plans["chains"]) > 3 and len(plans["stretches"]) > 3 and all("strategy=broadcast" in p for p in plans["stretches"])


def test_substring_places_travel_packed(spark, monkeypatch):
    """A document is a row of the seeds' table, whose places are matched as arrays: hot seeds in buckets, and the rest as before."""
    made, write = {}, substring_dedup.runtime.materialise
    monkeypatch.setattr(substring_dedup.runtime, "materialise", lambda df, name="table": made.setdefault(name, []).append((t := write(df, name)).count()) or t)
    got = substring_dedup.find_repeats(spark.createDataFrame(crossing(24), "doc_id long, text string"), hot=7).collect()
    assert made["places"] == [24]  # a row a place before
    assert made["shared"][0] > 0  # seeds of the line that all hold
    for d in range(12, 24):  # each holds a passage of the document twelve before
        assert any(r["doc_id"] == d and r["to_word"] - r["from_word"] >= 66 for r in got)


def test_seeds_equal_brute_force():
    """The leftmost least of every four hashes of one text, and equal seeds of a text numbered."""
    from winjoin.llm import textvec

    rng = np.random.default_rng(53)
    texts = [" ".join(f"w{v}" for v in rng.integers(0, n, 300)).encode() for n in (2, 9, 400)]
    off = np.r_[0, np.cumsum([len(t) for t in texts])]
    w = textvec.words(np.frombuffer(b"".join(texts), np.uint8), off)
    at, h = textvec.grams(w, 4)
    want = sorted({i + int(h[i : i + 4].argmin()) for i in range(len(h) - 3) if w.doc[at[i]] == w.doc[at[i + 3]]})
    got = substring_dedup.minimizers(w, 4, 4)
    assert got[0].tolist() == at[want].tolist() and got[1].tolist() == h[want].tolist()
    doc, numbers = w.doc[got[0]], substring_dedup.numbered(w.doc[got[0]], *got, reach=8)
    assert len(set(zip(doc.tolist(), numbers.tolist(), strict=True))) > len(set(zip(doc.tolist(), got[1].tolist(), strict=True)))
    for d, x, number, a in zip(doc, got[1], numbers, got[0], strict=True):
        if not ((doc == d) & (got[1] == x) & (got[0] < a)).any():
            assert number == x  # the first keeps its hash


def test_hashes_of_two_rows(spark):
    """Every hash of two rows passes, whichever batch they come in, and hardly any of one row."""
    rng = np.random.default_rng(47)
    once, twice, shut = (np.unique(rng.integers(-(1 << 63), 1 << 63, n)) for n in (20_000, 3_000, 1_000))

    def run(batches):
        for b in batches:
            yield b

    rows = spark.createDataFrame([(int(v), n == 0) for v, n in [*((v, 0) for v in once), *((v, n) for v in twice for n in (0, 1)), *((v, 2) for v in shut for _ in "ab")]], "h long, open boolean").repartition(7)
    sieve = substring_dedup._doubles(rows, run, "h")
    assert substring_dedup._doubled(sieve, twice.view(np.uint64)).all() and substring_dedup._doubled(sieve, once.view(np.uint64)).mean() < 0.05
    assert substring_dedup._doubled(sieve, shut.view(np.uint64)).all()
    sieve = substring_dedup._doubles(rows, run, "h", "open")
    assert substring_dedup._doubled(sieve, twice.view(np.uint64)).all() and substring_dedup._doubled(sieve, shut.view(np.uint64)).mean() < 0.05
    assert not substring_dedup._doubled(substring_dedup._doubles(rows.limit(0), run, "h"), once.view(np.uint64)).any()


def test_broadcasts_count_entries_of_lists(spark):
    rows = substring_dedup.runtime
    lists = spark.createDataFrame([(1, list(range(50))), (2, None), (3, [])], "doc_id long, los array<int>")
    assert rows.small_enough(lists, 53) and not rows.small_enough(lists, 52) and rows.small_enough(lists.limit(0), 0)
    assert rows.small_enough(lists.select("doc_id"), 3) and not rows.small_enough(lists.select("doc_id"), 2)


def test_words_that_common_grams_may_fill():
    """A key takes in the runs of common grams that touch it and long ones in reach, but no lone gram."""
    fill = lambda at: substring_dedup._may_fill(np.array([100]), np.array([120]), np.array(at, np.int32), 54, 4, 50).tolist()[0]
    assert not fill([]) and not fill([90, 95, 122, 130]) and not fill([60, 160])
    assert fill([*range(118, 144)]) and fill([74, 75]) and fill([142, 143]) and not fill([10, 11]) and not fill([176, 177])
    assert fill([86, 87, 132, 133]) and fill([*range(70, 98)])


def test_common_subsequence_of_long_gaps():
    import numpy as np

    r = np.random.default_rng(3)
    for n, m in ((1, 1), (7, 0), (40, 60), (300, 500)):
        a, b = r.integers(0, 9, n), r.integers(0, 9, m)
        row = [0] * (m + 1)
        for v in a:
            row = _row(row, v, b)
        assert substring_dedup._lcs(a, b) == row[-1]
    long = r.integers(0, 1 << 40, 3000)
    assert substring_dedup._lcs(long, np.insert(long, 5, [1, 2, 3])) == 3000  # nine million cells


def _row(row, v, b):
    new = [0]
    for j, w in enumerate(b):
        new.append(row[j] + 1 if v == w else max(new[j], row[j + 1]))
    return new


def test_near_duplicates(docs, none):
    got = by_id(superminhash.near_duplicates(docs))
    assert got[1]["n_shingles"] == 0 and got[1]["kept"] and got[2]["component_id"] == 2
    assert got[4]["component_id"] == 3 and not got[4]["kept"] and got[6]["component_id"] == 5 and got[None]["component_id"] is None
    assert superminhash.near_duplicates(docs).count() == len(DATA)
    kept = [r["doc_id"] for r in superminhash.keep_one_of_each(docs).collect()]
    assert sorted(x for x in kept if x) == [1, 2, 3, 5, 7, 8] and None in kept
    assert superminhash.near_duplicates(none).count() == 0


def test_quality(spark, docs, none):
    labels = spark.createDataFrame([(i, q) for i in range(1, 10) for q in (i % 2, None)] + [(None, 1)], "doc_id long, quality int")
    model = quality_mil.fit_quality(docs, labels)
    out = quality_mil.score_quality(docs.drop("score"), model).collect()
    assert len(out) == len(DATA) and all(0 <= r["score"] <= 1 for r in out)
    few = quality_mil.fit_quality(docs, labels, max_passages=3)  # whole bags of the first ids that hold so many
    assert not few.bias_only
    x, bag = np.random.default_rng(1).normal(size=(7, quality_mil.WIDTH)), np.array([0, 0, 0, 1, 2, 2, 2])
    p = model.p
    for n in range(3):  # plain forward pass of one bag
        h = [np.tanh(v @ p["W"] + p["b"]) for v in model._scaled(x[bag == n])]
        e = np.array([(np.tanh(v @ p["V"]) / (1 + np.exp(-(v @ p["U"])))) @ p["a"] for v in h])
        att = np.exp(e) / np.exp(e).sum()
        logit = sum(a * v for a, v in zip(att, h, strict=True)) @ p["w"] + p["c"][0]
        assert abs(model.score(bag, x, 3)[n] - 1 / (1 + np.exp(-logit))) < 1e-12
    unfit = quality_mil.fit_quality(none, labels)
    assert all(r["score"] == 0.5 for r in quality_mil.score_quality(docs.drop("score"), unfit).collect())
    assert quality_mil.score_quality(none.drop("score"), model).count() == 0


def test_language_keeps_every_letter(spark):
    """More letters than any fixed table holds: none shares a symbol with another."""
    letters = [chr(c) for c in range(0x4E00, 0x4E00 + 5000)]
    data = [(i, " ".join("".join(letters[(7 * i + 13 * j) % 2500 + 2500 * (i % 2)] for j in range(k, k + 6)) for k in range(0, 400, 6)), "even" if i % 2 == 0 else "odd", "s") for i in range(200)]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string")
    model = language_id.fit_language_models(docs)
    assert len(model.alphabet) > 4094 and (model.bits, model.order) == (13, 4)
    got = by_id(language_id.identify_language(docs, model))
    assert sum(got[i]["lang_pred"] == ("even" if i % 2 == 0 else "odd") for i in range(200)) >= 196
    assert language_id.width(32_766, 4) == (15, 4) and language_id.width(40_000, 4) == (16, 3)


def test_language_model_by_hand():
    """Interpolated Kneser-Ney by plain dictionaries gives the packed model's cross-entropy."""
    import collections
    import math

    import numpy as np

    texts = {"a": "abab abba baab", "b": "aabb bbaa abcab"}
    point = {x: ord(x) for t in texts.values() for x in t if x != " "}
    alphabet = np.array(sorted(set(point.values())), np.int64)
    order = 3
    shell = language_id.KneserNey.__new__(language_id.KneserNey)
    shell.alphabet = alphabet
    bits, _ = language_id.width(len(alphabet), order)
    seqs, grams = {}, []
    for lang, t in texts.items():
        raw = t.encode()
        of, sym = language_id.letters(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), shell.symbols())
        seqs[lang] = sym.tolist()
        grams.append(np.unique(language_id.packed(of, sym, order, bits), return_counts=True))
    model = language_id.KneserNey(sorted(texts), alphabet, grams, order)
    space = len(alphabet) + 2

    def plain(lang, sym):
        own = [0] * (order - 1) + seqs[lang]
        counts = {order: collections.Counter(tuple(own[i : i + order]) for i in range(len(seqs[lang])))}
        for n in range(order - 1, 0, -1):
            counts[n] = collections.Counter(g[1:] for g in counts[n + 1])

        def p(gram):
            n = len(gram)
            if n == 0:
                return 1 / space
            c = counts[n]
            n1, n2 = sum(v == 1 for v in c.values()), sum(v == 2 for v in c.values())
            d = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
            same = {g: v for g, v in c.items() if g[:-1] == gram[:-1]}
            mass = sum(same.values())
            return p(gram[1:]) if not mass else max(c[gram] - d, 0) * (gram in c) / mass + d * len(same) / mass * p(gram[1:])

        seq = [0] * (order - 1) + sym
        return -sum(math.log(p(tuple(seq[i : i + order]))) for i in range(len(sym))) / len(sym)

    test = b"abba cab"
    _, sym = language_id.letters(np.frombuffer(test, np.uint8), np.array([0, len(test)]), model.symbols())
    _, ce = model.cross_entropy(np.frombuffer(test, np.uint8), np.array([0, len(test)]))
    for i, lang in enumerate(model.langs):
        assert abs(ce[0, i] - plain(lang, sym.tolist())) < 1e-5


def test_language(docs, none):
    got = by_id(language_id.identify_language(docs, language_id.fit_language_models(docs)))
    assert got[1]["lang_pred"] == got[2]["lang_pred"] == got[7]["lang_pred"] == "und" and got[7]["score"] == 0
    assert got[3]["lang_pred"] == "de" and all(0 <= r["score"] <= 1 for r in got.values())
    assert language_id.fit_language_models(none) is None
    assert {r["lang_pred"] for r in language_id.identify_language(docs, None).collect()} == {"und"}


def test_neighbours(spark):
    nan = float("nan")
    data = [(i, [float(i % 5 + 1), 1.0, 0.5]) for i in range(60)] + [(100, None), (101, [0.0, 0.0, 0.0]), (102, [nan, 1.0, 1.0]), (103, [1.0]), (104, [None, 1.0, 1.0]), (None, [1.0, 1.0, 1.0])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>").withColumn("list", F.lit(1)).withColumn("v", F.lit("x"))
    got = ivfpq.search(df, F.col("vec_id") % 20 == 0).orderBy("query_id", "rank").collect()
    assert {r["query_id"] for r in got} == {0, 20, 40} and all(r["vec_id"] < 100 for r in got)
    first = [r["vec_id"] for r in got if r["query_id"] == 0]
    assert len(first) == 20 and first[:12] == [4, 9, 14, 19, 24, 29, 34, 39, 44, 49, 54, 59]  # ties by id
    assert ivfpq.search(df.limit(0), F.lit(True)).count() == 0
    twice = spark.createDataFrame(data[:60] + data[:30] + [(7, [9.0, 9.0, 9.0]), (0, [5.0, 1.0, 0.5])], "vec_id long, embedding array<float>")
    rows_ = [(i, v) for i, v in data[:60] + data[:30] + [(7, [9.0, 9.0, 9.0]), (0, [5.0, 1.0, 0.5])]]
    for block in (2000, 3):
        again = ivfpq.search(twice, F.col("vec_id") % 20 == 0, block_rows=block, probes=1 << 20).orderBy("query_id", "rank").collect()
        for q in (0, 20, 40):
            best = {}
            for a, x in rows_:
                for b, y in rows_:
                    if a == q and b != q:
                        best[b] = max(best.get(b, -1e9), sum(m * n for m, n in zip(x, y, strict=True)))
            want = sorted(best, key=lambda i: (-best[i], i))[:20]
            assert [r["vec_id"] for r in again if r["query_id"] == q] == want and [r["rank"] for r in again if r["query_id"] == q] == list(range(1, 21))
    few = spark.createDataFrame(data[:3], "vec_id long, embedding array<float>")
    assert ivfpq.search(few, F.col("vec_id") == 0).count() == 2


def test_contamination(spark, docs, none):
    bench = spark.createDataFrame([(1, PASSAGE), (2, "mit license"), (3, None), (None, "a b c"), (2, "Mit License")], "item_id long, text string")
    for block in (1_000_000, 3):  # one automaton, or one for each item
        found = decontaminate.find_contamination(docs, bench, block_words=block)
        got = {r["doc_id"]: r for r in found.collect()}
        assert got[8]["__hit_items"] == ["1"] and got[5]["__hit_items"] == ["2"]
        assert [(s["from"], s["to"]) for s in got[5]["__hit_spans"]] == [(1, 3), (5, 7)] and [(s["from"], s["to"]) for s in got[9]["__hit_spans"]] == [(2, 72)]
        assert got[None]["__hit_items"] == [] and got[None]["__hit_spans"] and got[1]["__n_words"] == 0
    report = by_id(decontaminate.contamination_report(docs, bench))
    assert report[8]["contaminated"] and not report[3]["contaminated"] and report[8]["n_hit"] == 70
    assert by_id(decontaminate.cut_spans(docs, bench))[9]["text"].split() == ["other", "start"]
    assert decontaminate.drop_contaminated(docs, bench).columns == docs.columns
    assert decontaminate.contamination_report(docs, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.contamination_report(none, bench).count() == 0
    named = docs.select("doc_id", "text", F.lit(7).alias("__n_words"), F.lit("x").alias("__hit_spans"))
    kept = decontaminate.drop_contaminated(named, bench)
    assert kept.columns == named.columns and kept.where("__n_words = 7 AND __hit_spans = 'x'").count() == kept.count() > 0
    assert decontaminate.cut_spans(named, bench).columns == named.columns


def test_automaton_is_small_and_whole():
    """Every window of a block is found again, and a state takes tens of bytes, not hundreds."""
    import pickle

    import numpy as np

    r = np.random.default_rng(1)
    items = [(str(i), " ".join(f"w{x}" for x in r.integers(0, 3000, 60)).encode()) for i in range(400)]
    block = decontaminate.Block(items, 13)
    assert len(pickle.dumps(block)) < 24_000 * 60
    for name, text in items[:50]:
        words = text.split()
        _, spans, found = decontaminate.scan_texts(block, pa.array([b"x y " + b" ".join(words[5:25])]))
        assert spans[0] == [(2, 22)] and name in found[0]


def test_pages(spark):
    x = html_extract.extract
    assert x(None) == x("") == x("<p></p>") == ""
    assert x("<p>a < b &amp; c&nbsp;d") == "a < b & c d"
    page = "<body><nav><a>Home</a></nav><article><h1>T</h1><p>one two<br>three</p><aside>ad ad</aside><script>var x='</p>'</script><p>four <a href=x>five</a></p></article><div class='comments'><p>nice post</p></div><!-- open"
    assert x(page) == "T\none two\nthree\nfour five"
    assert x("plain words only") == "plain words only"
    big = "<article>" + "<p>word word</p>" * 20_000 + "</article>"
    assert x(big).count("\n") == 19_999
    df = spark.createDataFrame([(1, None, None), (1, None, None), (None, "u", "<p>hi there</p>")], "page_id long, url string, html string").withColumn("text", F.lit(3))
    assert [(r["page_id"], r["text"], r["n_chars"]) for r in html_extract.extract_main_text(df).collect()] == [(1, "", 0), (1, "", 0), (None, "hi there", 8)]
    assert html_extract.extract_main_text(df.limit(0)).count() == 0


ODD = "<p>one two three four five six seven</p><p>eight nine ten eleven twelve</p><p>and so on it goes</p>"
ODD_TEXT = "one two three four five six seven\neight nine ten eleven twelve\nand so on it goes"


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<html><head><title>T</title><meta charset=x><body><nav><a>Home</a></nav><article>" + ODD + "</article>", ODD_TEXT),
        *[(f"<body><nav><a>Home</a></nav><article class='{c}'>{ODD}</article></body>", ODD_TEXT) for c in ("post legal-news", "search-engine-history", "side-effects")],
        *[(f"<body><nav><a>Home</a></nav><div class='{c}'>{ODD}</div></body>", ODD_TEXT) for c in ("post legal-news", "search-engine-history", "side-effects")],
        ("<body><form action=x><nav><a>Home</a></nav><div>" + ODD + "</div><input><button>Go</button></form></body>", ODD_TEXT),
        ("<body><article><p>a sum <math><mi>x</mi> + <mn>2</mn></math> here</p></article></body>", "a sum x + 2 here"),
        ("<body><div><header><h1>Heading words</h1></header>" + ODD + "</div></body>", "Heading words\n" + ODD_TEXT),
        ("<body><header><h1>The Daily</h1><nav><a>Sport</a></nav></header><div>" + ODD + "</div><div class='cookie-notice'>we use cookies</div><div id=ad_slot-2>buy now</div></body>", ODD_TEXT),
        ("<body><main><h1>Title</h1>" + ODD + "<form><label>Your mail</label><input></form></main></body>", "Title\n" + ODD_TEXT),
    ],
)
def test_pages_of_odd_markup(page, text):
    assert html_extract.extract(page) == text


def test_scan_equals_brute_force():
    import random

    r = random.Random(8)
    for _ in range(300):
        v = [r.choice([-3, -1, 0, 1, 2, 5]) for _ in range(r.randrange(1, 14))]
        first, last = html_extract.best_run([float(x) for x in v])
        best = max((sum(v[i : j + 1]) for i in range(len(v)) for j in range(i, len(v))), default=0)
        assert (sum(v[first : last + 1]) if first >= 0 else 0) == max(best, 0)


def test_scan_decides_without_an_article(spark):
    """Pages whose article is a plain div, with plain text around it: the run leaves out what all plain text would hold."""
    import re

    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    learned = html_extract.learn(pages)
    right = wrong = n = 0
    for r in pages.collect():
        want = html_extract.extract(r["html"], learned)
        bare = re.sub(r"<(/?)article[^>]*>", r"<\1div>", r["html"])
        around = bare.replace("<div><h1>", "<div>Start <a>Archive</a> | <a>Links</a> | <a>Help</a></div><div><h1>", 1)
        everything = "\n".join(v for k, v, c in html_extract.token_row(around) if k == "text" and c in ("plain", "main"))
        n += 1
        right += html_extract.extract(around, learned) == want
        wrong += " ".join(everything.split()) == " ".join(want.split())
    assert right >= 0.95 * n and wrong == 0


def test_weights_come_from_the_labels():
    by_context, by_tag = html_extract.fit_weights()
    assert by_context["main"] > 0 > by_context["beside"] and by_context["boiler"] < 0 and by_context["plain"] > by_context["link"]
    assert by_tag["a"] < by_tag["p"] <= 0
    assert html_extract.self_labelled("<p>x</p>") is None and html_extract.self_labelled("<article>a</article><article>b</article>") is None


def test_mix(docs, none):
    mix = curriculum_mix.curriculum_mix(docs)
    rows = mix.collect()
    assert len(rows) == len(DATA) and all(0 <= r["taken"] <= 3 * r["size"] for r in rows)
    assert abs(sum(r["taken"] for r in rows) - sum(r["size"] for r in rows)) <= 4
    again = curriculum_mix.curriculum_mix(docs.repartition(5))
    assert mix.exceptAll(again).count() == 0
    assert curriculum_mix.curriculum_mix(none).count() == 0
    assert curriculum_mix.curriculum_mix(docs.where("doc_id <= 2")).agg(F.sum("taken")).first()[0] == 0
    times = [r["time"] for r in curriculum_mix.training_order(mix).collect()]
    assert times == sorted(times)


def test_schedule_inverse(spark):
    for knots in curriculum_mix.SCHEDULES:
        due = spark.range(0, 101).select((F.col("id") / 100).alias("y"))
        got = [r["t"] for r in due.select(curriculum_mix.invert_schedule(knots, F.col("y")).alias("t")).collect()]
        total = sum((b[0] - a[0]) * (a[1] + b[1]) / 2 for a, b in zip(knots, knots[1:], strict=False))
        for i, t in enumerate(got):
            area = 0.0
            for (t0, m0), (t1, m1) in zip(knots, knots[1:], strict=False):
                u = min(max(t, t0), t1)
                area += (u - t0) * (m0 + (m0 + (m1 - m0) * (u - t0) / (t1 - t0))) / 2
            assert abs(area / total - i / 100) < 1e-9


def test_licenses(spark, docs, none):
    got = by_id(license_scan.scan_licenses(docs))
    assert got[5]["base_labels"] == "mit" and (got[5]["n_base"], got[5]["first_word"], got[5]["last_word"]) == (2, 1, 5)
    assert got[1]["labels"] == "" and got[1]["n_words"] == 0 and got[3]["n_base"] == 0
    edited = " ".join(license_scan.TEMPLATES["bsd", "text"].split()[:9] + ["really"] + license_scan.TEMPLATES["bsd", "text"].split()[9:])
    extra = spark.createDataFrame([(1, "x " + edited)], "doc_id long, text string")
    r = license_scan.scan_licenses(extra).first()
    assert r["labels"] == "bsd" and r["base_labels"] == "" and 0.7 < r["score"] <= 1
    assert license_scan.scan_licenses(docs).count() == len(DATA) and license_scan.scan_licenses(none).count() == 0


def test_licenses_verify_words(spark):
    """Words decide: a notice isn't that of a sibling license, an insertion doesn't part a quotation, shuffled words aren't one."""
    bsd, mit = (license_scan.TEMPLATES[n, "text"].split() for n in ("bsd", "mit"))
    insert = lambda t, n: " ".join(t[:12] + [f"new{i}" for i in range(n)] + t[12:])
    shuffled = " ".join(w for i in range(len(mit) - 4, -1, -4) for w in mit[i : i + 4])
    cases = [
        ("this is under the terms of the gnu general public license and more", "gpl"), ("it is under the terms of the gnu lesser general public license", "gpl,lgpl"),
        ("it is under the terms of the gnu affero general public license", "agpl,gpl"), ("licensed under cc by nc 4 0", "cc-by-nc"), ("licensed under cc by 4 0", "cc-by"),
        ("x " + insert(bsd, 8) + " y", "bsd"), (" ".join(bsd) + " " + " ".join(bsd), "bsd"), (shuffled, ""), ("lesser " * 3 + "under the terms of the gnu general public license", "gpl"),
    ]
    got = by_id(license_scan.scan_licenses(spark.createDataFrame([(i, t) for i, (t, _) in enumerate(cases)], "doc_id long, text string")))
    assert [got[i]["labels"] for i in range(len(cases))] == [c[1] for c in cases]
    whole = {n: t for (n, kind), t in license_scan.TEMPLATES.items() if "whole" in kind or "clauses" in kind}
    edited = [(i, "start of text " + " ".join(w for j, w in enumerate(t.split()) if j % 11) + " end") for i, t in enumerate(whole.values())]
    found = by_id(license_scan.scan_licenses(spark.createDataFrame(edited, "doc_id long, text string")))
    assert [found[i]["labels"] for i in range(len(whole))] == [*whole]
    n = len(bsd)
    assert [(r["from"], r["to"], r["share"]) for r in got[5]["spans"]] == [(1, n + 9, 1.0)]
    assert [(r["from"], r["to"], r["share"]) for r in got[6]["spans"]] == [(0, n, 1.0), (n, 2 * n, 1.0)]


def test_language_model(docs, none):
    got = brown_lm.score_texts(docs).collect()
    assert len(got) == len(DATA)
    one = {r["doc_id"]: r for r in got}
    assert one[1]["n_tokens"] == 1 and one[2]["n_tokens"] == 1 and one[3]["n_tokens"] == 120_001
    assert all(r["score"] <= 0 and r["base_score"] <= 0 for r in got)
    assert brown_lm.score_texts(none).count() == 0


def test_signatures_estimate_similarity():
    import numpy as np

    r = np.random.default_rng(1)
    error = []
    for _ in range(40):
        common, a, b = (r.integers(0, 2**63, n).astype(np.uint64) for n in (160, 20, 20))
        doc = np.repeat([0, 1], 180)
        sig = superminhash.superminhash(doc, np.r_[common, a, common, b], 2)
        error.append((sig[0] == sig[1]).mean() - 0.8)
    assert abs(np.mean(error)) < 0.02 and np.std(error) < 0.04
    small = superminhash.superminhash(np.zeros(1, np.int64), np.array([5], np.uint64), 2)
    assert np.isfinite(small[0]).all() and np.isinf(small[1]).all()
    assert sorted(np.floor(small[0])) == list(range(128))  # one element meets every register once


def test_banding_keeps_the_escape_small():
    for percent in (30, 50, 80, 85, 95):
        rows, bands = superminhash.banding(percent)
        assert rows * bands <= superminhash.REGISTERS
        assert rows == 1 or (1 - (percent / 100) ** rows) ** bands <= superminhash.ESCAPE
    assert superminhash.banding(85) == (5, 25) and superminhash.banding(80) == (4, 32)
