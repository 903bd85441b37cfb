"""License scan by diagonal voting.

Rolling hashes of k words of every text meet the templates' hashes in a Spark join; hashes that no template
has, nearly all, are left behind where the texts are read, by the same set of hashes. A match at text
word p and template word t lies on diagonal p - t; matches of one template vote for their diagonal, runs
of votes on neighbouring diagonals (edits shift a quotation by a word or two) merge, and a run becomes
a candidate. Verification goes back to the words of the text: those around a candidate, as many as twice
the template has, are aligned with the template's words in order, so runs that a long insertion parts join
again. A span is a quotation when enough of the template's words are in it in order, among them those that
tell the template from one of another label that holds nearly all of it ("lesser" from the plain notice).
A span whose words all belong to a larger span of another label goes ("cc by" inside "cc by nc").

Templates are fixed texts shipped here, so their broadcast has a fixed size; `MAX_TEMPLATE_WORDS`
guards templates that a caller passes. Short base phrases are counted exactly, word by word.

Defined cases: null and empty texts have no words, empty labels and score 0; texts shorter than k words
can still hold base phrases; repeated rows get a result each; repeated quotations count as places each;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

# Base phrases and their labels
BASE_PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

# Wording of public licenses and of the notices that name them
TEMPLATES = {
    ("mit", "text"): "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so",
    ("mit", "notice"): "released under the mit license",
    ("apache", "text"): "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at",
    ("apache", "notice"): "licensed under the apache license version 2 0",
    ("gpl", "text"): "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    ("gpl", "notice"): "this work is licensed under the gnu general public license version 3",
    ("lgpl", "notice"): "under the terms of the gnu lesser general public license",
    ("agpl", "notice"): "under the terms of the gnu affero general public license",
    ("bsd", "text"): "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    ("mpl", "text"): "this source code form is subject to the terms of the mozilla public license v 2 0",
    ("isc", "text"): "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted",
    ("cc-by-nc", "notice"): "licensed under cc by nc 4 0",
    ("cc-by-sa", "notice"): "licensed under cc by sa 4 0",
    ("cc-by", "notice"): "licensed under cc by 4 0",
    ("cc0", "notice"): "dedicated to the public domain under the cc0 1 0 universal",
    ("unlicense", "text"): "this is free and unencumbered software released into the public domain",
    ("proprietary", "notice"): "all rights reserved no part of this publication may be reproduced",
}
_WARRANTY_BSD = "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed in no event shall the copyright holder or contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage"
_CONDITIONS_BSD = "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution"
# whole texts of the short licenses, as far as they are the same for every holder
TEMPLATES |= {
    ("mit", "whole"): TEMPLATES["mit", "text"] + " subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    ("bsd", "two clauses"): f"{TEMPLATES['bsd', 'text']} 1 {_CONDITIONS_BSD.replace(' redistributions in', ' 2 redistributions in')} {_WARRANTY_BSD}",
    ("bsd", "three clauses"): f"{TEMPLATES['bsd', 'text']} 1 {_CONDITIONS_BSD.replace(' redistributions in', ' 2 redistributions in')} 3 neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission {_WARRANTY_BSD}",
    ("isc", "whole"): TEMPLATES["isc", "text"] + " provided that the above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software",
    ("apache", "whole notice"): TEMPLATES["apache", "text"] + " http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license",
    ("gpl", "whole notice"): TEMPLATES["gpl", "text"] + " this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public license for more details you should have received a copy of the gnu general public license along with this program if not see https www gnu org licenses",
    ("unlicense", "whole"): TEMPLATES["unlicense", "text"] + " anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means in jurisdictions that recognize copyright laws the author or authors of this software dedicate any and all copyright interest in the software to the public domain we make this dedication for the benefit of the public at large and to the detriment of our heirs and successors we intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law",
    ("zlib", "whole"): "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions the origin of this software must not be misrepresented you must not claim that you wrote the original software if you use this software in a product an acknowledgment in the product documentation would be appreciated but is not required altered source versions must be plainly marked as such and must not be misrepresented as being the original software this notice may not be removed or altered from any source distribution",
}
MAX_TEMPLATE_WORDS = 1_000_000


def _phrase_places(w: tv.Words, phrases: dict[str, str]) -> tuple[np.ndarray, np.ndarray]:
    """Start word (global index) and phrase number of every place where a phrase stands."""
    at, which = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for n, p in enumerate(phrases):
        h = tv.hash_words([p.encode()], tv.ALNUM)[0]
        k = len(h)
        if len(w.hash) < k:
            continue
        hit = np.flatnonzero(w.hash[: len(w.hash) - k + 1] == h[0])
        for i in range(1, k):
            hit = hit[w.hash[hit + i] == h[i]]
        hit = hit[w.doc[hit] == w.doc[hit + k - 1]]
        at.append(hit)
        which.append(np.full(len(hit), n))
    at, which = np.concatenate(at), np.concatenate(which)
    order = np.argsort(at, kind="stable")
    return at[order], which[order]


def align(words: list[int], masks: dict[int, int], n: int) -> list[int]:
    """Columns of an in-order alignment of words with a template of n words: bit rows, a clear bit ends one more match.

    masks: template positions of each word as bits. Row i answers for the first i words."""
    full = (1 << n) - 1
    v, out = full, [full]
    for w in words:
        u = v & masks.get(w, 0)
        v = ((v + u) | (v - u)) & full
        out.append(v)
    return out


def _best_end(rows: list[int], n: int) -> int:
    """Number of words after which matches less a fifth of the words peak."""
    return max(range(len(rows)), key=lambda i: (n - rows[i].bit_count() - 0.2 * i, -i))


def quotation(words: list[int], template: list[int]) -> tuple[list[int], list[int]]:
    """Places in words and in the template of the best quotation's aligned words; both ascend."""
    n = len(template)
    ahead: dict[int, int] = {}
    behind: dict[int, int] = {}
    for i, w in enumerate(template):
        ahead[w] = ahead.get(w, 0) | 1 << i
        behind[w] = behind.get(w, 0) | 1 << (n - 1 - i)
    if sum(w in ahead for w in words) == 0:
        return [], []
    end = _best_end(align(words, ahead, n), n)
    start = end - _best_end(align(words[:end][::-1], behind, n), n)
    rows = align(words[start:end], ahead, n)
    at, t, i, j = [], [], end - start, n
    while i and j:
        low = (1 << j) - 1
        if (rows[i] & low).bit_count() == (rows[i - 1] & low).bit_count():
            i -= 1
        elif rows[i] >> (j - 1) & 1:
            j -= 1
        else:
            i, j = i - 1, j - 1
            at.append(start + i)
            t.append(j)
    return at[::-1], t[::-1]


def distinguishing(names: list[tuple[str, str]], words: list[list[int]], coverage: float) -> list[set[int]]:
    """Places of each template's words that a template of another label lacks, where that one would pass for it."""
    out: list[set[int]] = [set() for _ in names]
    for a, x in enumerate(words):
        for b, y in enumerate(words):
            if names[a][0] != names[b][0] and len(quotation(y, x)[1]) >= coverage * len(x):
                out[a] |= {i for i, w in enumerate(x) if w not in set(y)}
    return out


def verified(cands: list[tuple[int, list[tuple[int, int]]]], near: dict[int, int], words: list[list[int]], needed: list[set[int]], names: list[tuple[str, str]], coverage: float) -> list[tuple[int, int, str, float]]:
    """Quotations (from, to, label, share) of one text. cands: template and (text, template) places, most votes first; near: words by place."""
    own: list[tuple[int, frozenset[int], float]] = []
    taken: dict[int, list[tuple[int, int]]] = {}
    for n, hits in cands:
        size, spans = len(words[n]), taken.setdefault(n, [])
        for p, t in sorted(hits):
            if any(a <= p < b for a, b in spans):
                continue
            lo = max([0, p - 2 * t, *[b for _, b in spans if b <= p]])
            hi = min([p + 2 * (size - t), *[a for a, _ in spans if a > p]])
            places = [i for i in range(lo, hi) if i in near]
            at, found = quotation([near[i] for i in places], words[n])
            if len(at) >= coverage * size and needed[n] <= set(found) and places[at[-1]] - places[at[0]] < 2 * size:
                spans.append((places[at[0]], places[at[-1]] + 1))
                own.append((n, frozenset(places[i] for i in at), len(at) / size))
    out = [(min(at), max(at) + 1, names[n][0], share) for n, at, share in own if not any(names[m][0] != names[n][0] and at < more for m, more, _ in own)]
    return sorted(out)


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: dict[tuple[str, str], str] = TEMPLATES, phrases: dict[str, str] = BASE_PHRASES, k: int = 3, slack: int = 3, coverage: float = 0.75) -> DataFrame:
    """One row a document: words, base places, base labels, all labels, verified spans, score."""
    spark = docs.sparkSession
    runtime.bound_batches(spark)
    names = sorted(templates)
    hashes = tv.hash_words([templates[n].encode() for n in names], tv.ALNUM)
    if sum(map(len, hashes)) > MAX_TEMPLATE_WORDS:
        raise ValueError(f"templates have more than {MAX_TEMPLATE_WORDS} words; scan in groups of templates")
    rows, keys = [], []
    for n, h in enumerate(hashes):
        one = np.zeros(len(h), np.int64)
        at, g = tv.grams(tv.Words(one, one, one, h, np.array([len(h)])), k)
        keys.append(g)
        rows += [(int(x), n, int(t), len(h)) for x, t in zip(g.view(np.int64), at, strict=True)]
    known = np.unique(np.concatenate(keys))
    table = spark.createDataFrame(rows, "gram long, template int, t_pos int, t_len int")
    labels = [*phrases.values()]
    reach = 2 * max(map(len, hashes), default=0)
    words = [h.tolist() for h in hashes]
    needed = distinguishing(names, words, coverage)

    def run(batches):
        for b in batches:
            for i, j, buf, off in tv.pieces(b.column("text")):
                w = tv.words(buf, off, tv.ALNUM)
                at, g = tv.grams(w, k)
                keep = tv.lookup(known, g) >= 0
                at, g = at[keep], g[keep]
                pos, docs_of = at - w.first[w.doc[at]], w.doc[at]
                places, which = _phrase_places(w, phrases)
                own = w.doc[places]
                n_base = np.bincount(own, minlength=j - i).astype(np.int64)
                first, last = np.full(j - i, -1, np.int64), np.full(j - i, -1, np.int64)
                start = places - w.first[own]
                np.maximum.at(last, own, start)
                first[own[::-1]] = start[::-1]
                found = [set() for _ in range(j - i)]
                for d, n in zip(own.tolist(), which.tolist(), strict=True):
                    found[d].add(labels[n])
                matches = np.bincount(docs_of, minlength=j - i)
                # words within reach of a match, by a running count of the reaches that are open
                open_ = np.zeros(len(w.hash) + 1, np.int64)
                np.add.at(open_, np.maximum(at - reach, w.first[docs_of]), 1)
                np.add.at(open_, np.minimum(at + reach, w.first[docs_of + 1]), -1)
                near = np.flatnonzero(np.cumsum(open_[:-1]) > 0)
                near_words = pa.StructArray.from_arrays([pa.array((near - w.first[w.doc[near]]).astype(np.int32)), pa.array(w.hash[near].view(np.int64))], ["pos", "word"])
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("row")[i:j], b.column("doc_id")[i:j], pa.array(w.counts), pa.array(n_base), pa.array(first, mask=first < 0), pa.array(last, mask=last < 0),
                        pa.array([",".join(sorted(f)) for f in found]),
                        tv.ragged(pa.StructArray.from_arrays([pa.array(g.view(np.int64)), pa.array(pos.astype(np.int32))], ["gram", "pos"]), matches),
                        tv.ragged(near_words, np.bincount(w.doc[near], minlength=j - i)),
                    ],
                    names=["row", "doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "grams", "near"],
                )

    slim = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    id_type = slim.schema["doc_id"].dataType.simpleString()
    # written out, so that the row numbers that the two uses join by are the same
    base = runtime.materialise(slim.mapInArrow(run, f"row long, doc_id {id_type}, n_words long, n_base long, first_word long, last_word long, base_labels string, grams array<struct<gram:long,pos:int>>, near array<struct<pos:int,word:long>>"), "licenses")
    votes = base.select("row", F.explode("grams").alias("m")).join(F.broadcast(table), F.col("m.gram") == F.col("gram"))
    votes = votes.select("row", "template", F.struct(F.col("m.pos").alias("pos"), "t_pos").alias("hit"), (F.col("m.pos") - F.col("t_pos")).alias("diagonal"))
    # votes of one diagonal, then runs of neighbouring diagonals of one document and template
    diag = votes.groupBy("row", "template", "diagonal").agg(F.collect_list("hit").alias("hits"))
    by_diagonal = Window.partitionBy("row", "template").orderBy("diagonal")
    diag = diag.withColumn("new", (F.col("diagonal") - F.lag("diagonal").over(by_diagonal) > slack).cast("int")).withColumn("band", F.sum(F.coalesce("new", F.lit(0))).over(by_diagonal))
    runs = diag.groupBy("row", "template", "band").agg(F.flatten(F.collect_list("hits")).alias("hits"))
    cands = runs.groupBy("row").agg(F.collect_list(F.struct("template", "hits")).alias("cands")).join(base.where(F.size("grams") > 0).select("row", "near"), "row")

    def verify(batches):
        for b in batches:
            out = []
            for cand, near in zip(b.column("cands"), b.column("near"), strict=True):
                flat = near.values
                place = dict(zip(flat.field("pos").to_pylist(), flat.field("word").to_numpy(zero_copy_only=False).view(np.uint64).tolist(), strict=True))
                runs = [(c["template"], [(h["pos"], h["t_pos"]) for h in c["hits"]]) for c in cand.as_py()]
                runs.sort(key=lambda c: (-len(c[1]), c[0], min(c[1])))
                out.append([{"from": x, "to": y, "label": n, "share": q} for x, y, n, q in verified(runs, place, words, needed, names, coverage)])
            kind = pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64()), ("label", pa.string()), ("share", pa.float64())]))
            yield pa.RecordBatch.from_arrays([b.column("row"), pa.array(out, kind)], names=["row", "spans"])

    spans = "array<struct<from:long,to:long,label:string,share:double>>"
    found = cands.select("row", "cands", "near").mapInArrow(verify, f"row long, spans {spans}")
    keep = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels"]
    out = base.select("row", *keep).join(found, "row", "left").select(*keep, F.coalesce("spans", F.array().cast(spans)).alias("spans"))
    out = out.withColumn("best", F.coalesce(F.array_max("spans.share"), F.lit(0.0)))
    base_set = F.when(F.col("base_labels") == "", F.array().cast("array<string>")).otherwise(F.split("base_labels", ","))
    all_labels = F.array_join(F.array_sort(F.array_union(base_set, F.col("spans.label"))), ",")
    score = F.when(F.col("n_base") > 0, F.greatest(F.col("best"), F.lit(0.9))).otherwise(F.col("best"))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", all_labels.alias("labels"), F.least(score, F.lit(1.0)).alias("score"), "spans")
