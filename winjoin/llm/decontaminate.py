"""Benchmark decontamination with a generalised suffix automaton over the test items' words.

Training words stream through the automaton, which keeps the longest suffix that occurs in some item.
A window is `window` consecutive item words; an item with fewer words is one window as a whole.
Every word inside an occurrence of a window is hit.

Automata hold at most `block_words` item words; a larger benchmark is worked through block by block,
each block adding its hits to the rows' earlier ones, so the broadcast has a fixed bound. The driver builds a
block's automaton once; workers get it as flat sorted arrays, about 40 bytes an item word.

Defined cases: null and empty texts have no words and no hits; items without words match nothing;
an item with a null id hits words but is not listed; repeated item ids count once; repeated documents
are each scanned; an empty benchmark leaves every document clean; other columns pass through untouched.
"""

from __future__ import annotations

from array import array
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

BLOCK_WORDS = 500_000
_SPANS, _ITEMS, _WORDS = "__hit_spans", "__hit_items", "__n_words"


class Automaton:
    """States of all substrings of the items; windows are registered at the state that spells them.

    Built on dictionaries, then packed: a state's steps are a run of sorted words and their targets."""

    def __init__(self, items: list[tuple[str | None, list[int]]], window: int):
        self.go: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        for _, seq in items:
            last = 0
            for c in seq:
                last = self._add(last, c)
        self.windows: dict[int, list[tuple[int, set[str]]]] = {}
        for name, seq in items:
            n = min(window, len(seq))
            if n:
                for state, length in self._walk(seq):
                    if length >= n:
                        self._register(state, n, name)
        big = 1 << 60
        self.need = [big] * len(self.go)  # shortest window that ends wherever the state does
        for v in sorted(range(len(self.go)), key=self.length.__getitem__):
            up = self.need[self.link[v]] if v else big
            self.need[v] = min([up, *(n for n, _ in self.windows.get(v, ()))])
        self.shortest = min(self.need, default=big)
        self._pack()

    def _pack(self) -> None:
        sizes = np.fromiter((len(g) for g in self.go), np.int32, len(self.go))
        self.first = array("i", np.r_[0, np.cumsum(sizes)].astype(np.int32).tobytes())
        self.word, self.target = array("i"), array("i")
        for g in self.go:
            for c in sorted(g):
                self.word.append(c)
                self.target.append(g[c])
        self.link, self.length, self.need = array("i", self.link), array("i", self.length), array("q", self.need)
        del self.go

    def step(self, state: int, c: int) -> int:
        """The state after one more word, or -1."""
        lo, hi = self.first[state], self.first[state + 1]
        at = bisect_left(self.word, c, lo, hi)
        return self.target[at] if at < hi and self.word[at] == c else -1

    def _add(self, last: int, c: int) -> int:
        go, link, length = self.go, self.link, self.length

        def split(p: int) -> int:
            q = go[p][c]
            if length[q] == length[p] + 1:
                return q
            copy = len(go)
            go.append(dict(go[q]))
            link.append(link[q])
            length.append(length[p] + 1)
            link[q] = copy
            while p >= 0 and go[p].get(c) == q:
                go[p][c] = copy
                p = link[p]
            return copy

        if c in go[last]:
            return split(last)
        new, p = len(go), last
        go.append({})
        link.append(0)
        length.append(length[last] + 1)
        while p >= 0 and c not in go[p]:
            go[p][c] = new
            p = link[p]
        if p >= 0:
            link[new] = split(p)
        return new

    def _walk(self, seq) -> Iterator[tuple[int, int]]:
        v = size = 0
        for c in seq:
            while v and c not in self.go[v]:
                v = self.link[v]
                size = self.length[v]
            if c in self.go[v]:
                v, size = self.go[v][c], size + 1
            yield v, size

    def _register(self, state: int, n: int, name: str | None) -> None:
        while self.length[self.link[state]] >= n:
            state = self.link[state]
        here = self.windows.setdefault(state, [])
        for size, names in here:
            if size == n:
                break
        else:
            names = set()
            here.append((n, names))
        if name is not None:
            names.add(name)

    def scan(self, seq: list[int]) -> tuple[list[tuple[int, int]], set[str]]:
        """Merged spans [from, to) of hit words, and the items whose windows occur."""
        step, link, length, need = self.step, self.link, self.length, self.need
        spans: list[tuple[int, int]] = []
        found: set[str] = set()
        v = size = 0
        for at, c in enumerate(seq):
            to = step(v, c)
            while to < 0 and v:
                v = link[v]
                size = length[v]
                to = step(v, c)
            if to < 0:
                continue
            v, size = to, size + 1
            if size >= need[v]:
                longest, u = 0, v
                while u > 0:
                    for n, names in self.windows.get(u, ()):
                        if n <= size:
                            longest = max(longest, n)
                            found |= names
                    u = link[u]
                a = at + 1 - longest
                while spans and spans[-1][1] >= a:
                    a = min(a, spans.pop()[0])
                spans.append((a, at + 1))
        return spans, found


class Block:
    """Items of one automaton with the sorted word hashes that its word numbers stand for."""

    def __init__(self, items: list[tuple[str | None, bytes]], window: int):
        seqs = tv.hash_words([t for _, t in items], tv.ALNUM)
        self.vocab = np.unique(np.concatenate([*seqs, np.zeros(0, np.uint64)]))
        self.automaton = Automaton([(n, tv.lookup(self.vocab, s).tolist()) for (n, _), s in zip(items, seqs, strict=True)], window)


def scan_texts(block: Block, texts: pa.Array) -> tuple[np.ndarray, list[list[tuple[int, int]]], list[set[str]]]:
    vocab, automaton = block.vocab, block.automaton
    total = np.zeros(len(texts), np.int64)
    spans: list[list[tuple[int, int]]] = [[] for _ in range(len(texts))]
    items: list[set[str]] = [set() for _ in range(len(texts))]
    for i, j, buf, off in tv.pieces(texts):
        w = tv.words(buf, off, tv.ALNUM)
        total[i:j] = w.counts
        ids = tv.lookup(vocab, w.hash)
        # only runs of known words inside one text, as long as the shortest window, can hold a match
        ok = ids >= 0
        cut = np.r_[True, (w.doc[1:] != w.doc[:-1]) | ~ok[1:] | ~ok[:-1]] if len(ok) else ok
        head = np.flatnonzero(cut)
        tail = np.r_[head[1:], len(ok)]
        for a, b in zip(*(x[ok[head] & (tail - head >= automaton.shortest)] for x in (head, tail)), strict=True):
            got, names = automaton.scan(ids[a:b].tolist())
            if got:
                d = int(w.doc[a])
                base = int(a - w.first[d])
                spans[i + d] += [(base + x, base + y) for x, y in got]
                items[i + d] |= names
    return total, spans, items


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


_LIST = pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())]))


def _pass(df: DataFrame, text_col: str, block, first: bool) -> DataFrame:
    old = df.columns if first else df.columns[:-3]

    def run(batches):
        for b in batches:
            n, spans, items = scan_texts(block.value, b.column(b.schema.get_field_index(text_col)))
            if not first:
                for k, (s, t) in enumerate(zip(b.column(len(old) + 1).to_pylist(), b.column(len(old) + 2).to_pylist(), strict=True)):
                    spans[k] += [(x["from"], x["to"]) for x in s]
                    items[k] |= set(t)
            yield pa.RecordBatch.from_arrays(
                [b.column(i) for i in range(len(old))] + [pa.array(n), pa.array([[{"from": a, "to": z} for a, z in _merged(s)] for s in spans], _LIST), pa.array([sorted(t) for t in items], pa.list_(pa.string()))],
                names=[*old, _WORDS, _SPANS, _ITEMS],
            )

    return df.mapInArrow(run, runtime.with_columns(df.select(*[F.col(f"`{c}`") for c in old]), f"{_WORDS} long, {_SPANS} array<struct<from:long,to:long>>, {_ITEMS} array<string>"))


def find_contamination(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = 13, block_words: int = BLOCK_WORDS) -> DataFrame:
    """docs with n_words, hit spans (word positions) and items whose windows occur, as extra columns; docs must not hold these names."""
    clash = {_WORDS, _SPANS, _ITEMS} & set(docs.columns)
    if clash:
        raise ValueError(f"rename {sorted(clash)} first")
    runtime.bound_batches(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    rows = benchmark.select(F.col(item_col).cast("string").alias("item"), F.col(item_text_col).cast("binary").alias("text"))
    out, items, size, first = docs, [], 0, True
    for r in rows.toLocalIterator():
        items.append((r["item"], bytes(r["text"] or b"")))
        size += len(items[-1][1]) // 4 + 1
        if size >= block_words:
            out, first = runtime.materialise(_pass(out, text_col, sc.broadcast(Block(items, window)), first), "hits"), False
            items, size = [], 0
    if items or first:
        out = _pass(out, text_col, sc.broadcast(Block(items, window)), first)
    return out


def _plain(name: str) -> str:
    """A column's name while hits are beside it: names of the hit columns make way."""
    return f"doc{name}" if name.endswith((_WORDS, _SPANS, _ITEMS)) else name


def _renamed(docs: DataFrame) -> DataFrame:
    return docs.select(*[F.col(f"`{c}`").alias(_plain(c)) for c in docs.columns])


def contamination_report(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 13, coverage: float = 0.05) -> DataFrame:
    """One row a document: words, hit words, spans, items found, and whether hits reach the coverage limit."""
    slim = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    found = find_contamination(slim, benchmark, "text", window=window)
    n_hit = F.aggregate(_SPANS, F.lit(0).cast("long"), lambda s, x: s + x["to"] - x["from"])
    share = round(1 / coverage)
    return found.select(
        "doc_id", F.col(_WORDS).alias("n_words"), n_hit.alias("n_hit"), F.size(_ITEMS).cast("long").alias("n_items"), F.col(_ITEMS).alias("items"), F.col(_SPANS).alias("spans")
    ).withColumn("contaminated", (F.col("n_hit") > 0) & (F.col("n_hit") * share >= F.col("n_words")))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = 13, coverage: float = 0.05) -> DataFrame:
    """The documents below the coverage limit, with their own columns; order and other columns stay."""
    found = find_contamination(_renamed(docs), benchmark, _plain(text_col), window=window)
    n_hit = F.aggregate(_SPANS, F.lit(0).cast("long"), lambda s, x: s + x["to"] - x["from"])
    return found.where(~((n_hit > 0) & (n_hit * round(1 / coverage) >= F.col(_WORDS)))).select(*[F.col(f"`{_plain(c)}`").alias(c) for c in docs.columns])


def cut_spans(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", window: int = 13, longest: int = 0) -> DataFrame:
    """Remove hit spans longer than `longest` words from the texts instead of whole documents."""
    found = find_contamination(_renamed(docs), benchmark, _plain(text_col), window=window)
    old = docs.columns
    at = old.index(text_col)

    def run(batches):
        for b in batches:
            texts = b.column(at)
            spans = b.column(_SPANS).to_pylist()
            new = []
            for t, s in zip(texts.to_pylist(), spans, strict=True):
                cut = [x for x in s if x["to"] - x["from"] > longest]
                if cut:
                    raw = t.encode()
                    w = tv.words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), tv.ALNUM)
                    for x in reversed(cut):
                        raw = raw[: w.start[x["from"]]] + raw[w.end[x["to"] - 1] :]
                    t = raw.decode()
                new.append(t)
            yield pa.RecordBatch.from_arrays([pa.array(new, pa.string()) if i == at else b.column(i) for i in range(len(old))], names=old)

    return found.mapInArrow(run, runtime.with_columns(docs, ""))
