"""Queries opN_<name> over the test tables, and DuckDB SQL where it can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contamination_report

    out = contamination_report(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op7_curriculum_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .curriculum_mix import curriculum_mix

    mix = curriculum_mix(_read(spark, sf_dir, "documents"))
    first = F.try_element_at("times", F.lit(1))
    return mix.select("doc_id", "size", "source_size", "target", "taken", "copies", first.alias("first_time")).orderBy(F.asc_nulls_last("first_time"), "doc_id")


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .license_scan import scan_licenses

    return scan_licenses(_read(spark, sf_dir, "documents")).drop("spans")


def op1_collinear_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import find_repeats

    return find_repeats(_read(spark, sf_dir, "documents"))


def op2_attention_mil(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_mil import accepted, fit_quality, score_quality
    from .runtime import in_fold

    docs = _read(spark, sf_dir, "documents")
    model = fit_quality(docs, _read(spark, sf_dir, "labels"))
    scored = score_quality(docs.select("doc_id", F.col("text").cast("binary").alias("text")), model)
    return scored.select("doc_id", in_fold("doc_id", 5, 0).alias("held_out"), "score", accepted(F.col("score")).alias("predicted"))


def op3_kneser_ney_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language_id import fit_language_models, identify_language
    from .runtime import in_fold

    docs = _read(spark, sf_dir, "documents")
    return identify_language(docs, fit_language_models(docs)).withColumn("held_out", in_fold("doc_id", 5, 0))


def op4_ivfpq(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .ivfpq import search

    return search(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op6_max_subsequence(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_extract import extract_main_text

    return extract_main_text(_read(spark, sf_dir, "pages"))


def op10_brown_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .brown_lm import score_texts
    from .runtime import in_fold

    return score_texts(_read(spark, sf_dir, "documents")).withColumn("held_out", in_fold("doc_id", 7, 2))


def op9_superminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .superminhash import near_duplicates

    return near_duplicates(_read(spark, sf_dir, "documents"))


_ALNUM_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP5_SQL = f"""
WITH d AS (SELECT doc_id, {_ALNUM_WORDS} AS w FROM documents),
b AS (SELECT item_id, {_ALNUM_WORDS} AS w FROM benchmark),
bw AS (SELECT DISTINCT cast(item_id AS varchar) AS item, least(13, len(w)) AS n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') AS win
       FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - 12))) AS i FROM b WHERE len(w) > 0)),
ns AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS win
       FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS i FROM d, ns WHERE len(w) >= n)),
hit AS (SELECT dw.doc_id, dw.i, dw.n, bw.item FROM dw JOIN bw USING (n, win)),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(i, i + n - 1)) AS p FROM hit) GROUP BY 1),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY 1)
SELECT d.doc_id, cast(len(w) AS bigint) AS n_words, cast(coalesce(n_hit, 0) AS bigint) AS n_hit, cast(coalesce(n_items, 0) AS bigint) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN it USING (doc_id)
"""

OP7_SQL = """
WITH s AS (SELECT doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS bigint) AS size, md5(coalesce(cast(doc_id AS varchar), '')) AS key FROM documents),
p AS (SELECT source, cast(sum(size) AS bigint) AS source_size, count(*) AS source_rows FROM s GROUP BY source),
c AS (SELECT *, (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 AS cls FROM p),
w AS (SELECT *, CASE cls WHEN 0 THEN 5.0::double WHEN 1 THEN 2.0::double ELSE 1.0::double END AS weight FROM c),
l AS (SELECT *, (sum(source_size) OVER () - 3.0::double * coalesce(sum(source_size) OVER (f ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
               / sum(weight) OVER (f ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
      FROM w WINDOW f AS (ORDER BY source_size * 3.0::double / weight, source IS NULL, source)),
t AS (SELECT *, least(source_size * 3.0::double, weight * max(level) OVER ()) AS target FROM l),
u AS (SELECT *, cast(CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS bigint) AS passes FROM t),
v AS (SELECT *, cast(round(target - passes * source_size) AS bigint) AS rest FROM u),
x AS (SELECT s.*, v.source_size, v.target, v.passes, v.rest, v.cls,
             cast(coalesce(sum(size) OVER (PARTITION BY s.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS bigint) AS before
      FROM s JOIN v ON s.source IS NOT DISTINCT FROM v.source),
y AS (SELECT *, greatest(0, least(size, rest - before)) AS part, (cast(before AS double)) / target AS due FROM x),
z AS (SELECT *, passes * size + part AS taken, CASE WHEN size > 0 THEN passes + (part > 0)::bigint ELSE 0 END AS copies FROM y)
SELECT doc_id, size, source_size, target, cast(taken AS bigint) AS taken, cast(copies AS integer) AS copies,
       CASE WHEN copies > 0 THEN round(CASE cls
         WHEN 0 THEN 0.0 + (sqrt(greatest(0.0::double, 1.5625::double + due * -1.0::double)) - 1.25::double) / -0.5::double
         WHEN 1 THEN 0.0 + due
         ELSE CASE WHEN due < 0.375::double THEN 0.0 + (sqrt(greatest(0.0::double, 0.25::double + due * 2.0::double)) - 0.5::double) / 1.0::double
                   ELSE 0.5::double + (sqrt(greatest(0.0::double, 1.0::double + (due - 0.375::double) * 2.0::double)) - 1.0::double) / 1.0::double END END, 9) END AS first_time
FROM z
"""

OP9_SQL = """
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(w[i:i + 2], ' ') AS g FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(1, len(w) - 2))) AS i FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 85 * (x.n + y.n - shared)),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b),
c AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT d.doc_id, cast(coalesce(n.n, 0) AS bigint) AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM d LEFT JOIN n USING (doc_id) JOIN c USING (doc_id)
"""

QUERIES = {"op1_collinear_chains": op1_collinear_chains, "op2_attention_mil": op2_attention_mil, "op3_kneser_ney_langid": op3_kneser_ney_langid, "op4_ivfpq": op4_ivfpq, "op5_decontaminate": op5_decontaminate, "op7_curriculum_mix": op7_curriculum_mix, "op8_license_scan": op8_license_scan, "op9_superminhash": op9_superminhash, "op6_max_subsequence": op6_max_subsequence, "op10_brown_classes": op10_brown_classes}
ORACLES = {"op5_decontaminate": OP5_SQL, "op7_curriculum_mix": OP7_SQL, "op9_superminhash": OP9_SQL}
