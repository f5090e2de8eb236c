"""Registered queries of the training-data operators: each applies its operator to the whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from formharvest.llm import fingerprints, jaccard_join, langid, line_dedup, media, nbest_pieces, packing, quality_knn, secret_scan, toxicity
from formharvest.llm._io import crc_mod, documents


def op1_nbest_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nbest_pieces.summary(documents(spark, sf_dir))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.tokenize_and_pack(documents(spark, sf_dir)).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held_out = crc_mod("doc_id", 4) == 2
    found = langid.predict(docs, langid.fit(docs, ~held_out))
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "cosine")


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.find_secrets(documents(spark, sf_dir))
    of = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        of("assign").alias("n_assign"),
        of("access").alias("n_access"),
        of("hex").alias("n_hex"),
        F.sha2(secret_scan.join_spans("base"), 256).alias("base_sha256"),
        secret_scan.join_spans("spans").alias("spans"),
    )


def op5_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint_versions(documents(spark, sf_dir))


def op6_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.features(media.store_texts(documents(spark, sf_dir)))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.find(documents(spark, sf_dir)).drop("copy")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return toxicity.predict(docs, toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.near_duplicates(documents(spark, sf_dir))


def op10_quality_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held_out = crc_mod("doc_id", 3) == 1
    sample = quality_knn.labelled_sample(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), "quality", ~held_out)
    return quality_knn.predict(docs, quality_knn.fit(sample)).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_nbest_pieces, op2_best_fit_packing, op3_language_id, op4_secret_scan, op5_fingerprint, op6_media_columns, op7_line_dedup, op8_toxicity, op9_jaccard_join, op10_quality_neighbours)} | {"pipeline": pipeline}


#: Line dedup in SQL, from characters to words, units, their first occurrences, runs, extended ends and passages.
LINE_DEDUP_SQL = rf"""
WITH chars AS (SELECT doc_id, unnest(string_split(text, '')) AS c, unnest(range(length(text))) AS i FROM documents WHERE text <> ''),
kinds AS (SELECT doc_id, i, lower(c) AS c, regexp_matches(c, '[\p{{L}}\p{{N}}]') AS letter, sum((c = chr(10))::INT) OVER (PARTITION BY doc_id ORDER BY i) AS line FROM chars),
opened AS (SELECT *, letter AND NOT coalesce(lag(letter) OVER (PARTITION BY doc_id ORDER BY i), false) AS opens FROM kinds),
placed AS (SELECT *, sum(opens::INT) OVER (PARTITION BY doc_id ORDER BY i) - 1 AS w FROM opened),
words AS (SELECT doc_id, w, min(line) AS line, min(i) AS s, max(i) + 1 AS e, string_agg(c, '' ORDER BY i) AS word,
  (sum(unicode(c)) * {line_dedup.PLAIN} + (sum(unicode(c) * i) - (min(i) - 1) * sum(unicode(c))) * {line_dedup.PLACED}) % {line_dedup.MODULUS} AS v FROM placed WHERE letter GROUP BY doc_id, w),
cuts AS (SELECT *, lead(w) OVER l IS NULL OR (coalesce(v < min(v) OVER (l ROWS BETWEEN {line_dedup.RADIUS} PRECEDING AND 1 PRECEDING), true) AND coalesce(v <= min(v) OVER (l ROWS BETWEEN 1 FOLLOWING AND {line_dedup.RADIUS} FOLLOWING), true)) AS cut
  FROM words WINDOW l AS (PARTITION BY doc_id, line ORDER BY w)),
natural_units AS (SELECT *, coalesce(sum(cut::INT) OVER (PARTITION BY doc_id ORDER BY w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS u FROM cuts),
parts AS (SELECT *, (row_number() OVER (PARTITION BY doc_id, u ORDER BY w) - 1) // {line_dedup.LONGEST} AS part FROM natural_units),
units AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY w0) AS place FROM
  (SELECT doc_id, min(w) AS w0, max(w) + 1 AS w1, min(s) AS s, max(e) AS e, string_agg(word, ' ' ORDER BY w) AS norm FROM parts GROUP BY doc_id, u, part)),
seen AS (SELECT *, row_number() OVER f AS nth, first_value(doc_id) OVER f AS first_doc_id, first_value(w0) OVER f AS f0, first_value(s) OVER f AS first_start FROM units WINDOW f AS (PARTITION BY norm ORDER BY doc_id, place)),
dups AS (SELECT *, place - row_number() OVER (PARTITION BY doc_id ORDER BY place) AS island FROM seen WHERE nth > 1),
ends AS (SELECT doc_id, island, min(w0) AS w0, max(w1) AS w1, arg_min(first_doc_id, place) AS ld, arg_min(f0, place) AS lw, arg_max(first_doc_id, place) AS rd, arg_max(f0 + w1 - w0, place) AS rw, arg_min(first_start, place) AS first_start FROM dups GROUP BY 1, 2),
steps AS (SELECT doc_id, w, word, s, e, s - lag(s) OVER d AS back, lead(e) OVER d - e AS forth FROM words WINDOW d AS (PARTITION BY doc_id ORDER BY w)),
far AS (SELECT x.doc_id, x.island, j, coalesce(a.word = b.word AND h.back < {1 << line_dedup.STEP_BITS}, false) AS l, coalesce(c.word = d.word AND g.forth < {1 << line_dedup.STEP_BITS}, false) AS r
  FROM ends x CROSS JOIN range({line_dedup.NEAR}) t(j) JOIN steps h ON h.doc_id = x.doc_id AND h.w = greatest(x.w0 - j, 0) LEFT JOIN steps a ON a.doc_id = x.doc_id AND a.w = x.w0 - 1 - j LEFT JOIN steps b ON b.doc_id = x.ld AND b.w = x.lw - 1 - j
  LEFT JOIN steps g ON g.doc_id = x.doc_id AND g.w = x.w1 - 1 + j LEFT JOIN steps c ON c.doc_id = x.doc_id AND c.w = x.w1 + j LEFT JOIN steps d ON d.doc_id = x.rd AND d.w = x.rw + j),
reach AS (SELECT doc_id, island, coalesce(min(j) FILTER (NOT l), {line_dedup.NEAR}) AS l, coalesce(min(j) FILTER (NOT r), {line_dedup.NEAR}) AS r FROM far GROUP BY 1, 2),
runs AS (SELECT doc_id, w0 - l AS a, w1 + r AS b, ld AS first_doc_id, first_start FROM ends JOIN reach USING (doc_id, island)),
apart AS (SELECT *, CASE WHEN a <= max(b) OVER (PARTITION BY doc_id ORDER BY a, b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS fresh FROM runs),
joined AS (SELECT *, sum(fresh) OVER (PARTITION BY doc_id ORDER BY a, b) AS passage FROM apart),
found AS (SELECT doc_id, min(a) AS a, max(b) AS b, arg_min(first_doc_id, a) AS first_doc_id, arg_min(first_start, a) AS first_start FROM joined GROUP BY doc_id, passage HAVING max(b) - min(a) >= {line_dedup.MIN_WORDS})
SELECT f.doc_id, CAST(x.s AS BIGINT) AS start, CAST(y.e AS BIGINT) AS "end", CAST(b - a AS INT) AS n_words, first_doc_id, CAST(first_start AS BIGINT) AS first_start
FROM found f JOIN steps x ON x.doc_id = f.doc_id AND x.w = a JOIN steps y ON y.doc_id = f.doc_id AND y.w = b - 1"""

#: The Jaccard join in SQL: all pairs that share a shingle, then everything reachable by links.
JACCARD_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x : x <> '') AS w FROM documents),
grams AS (SELECT DISTINCT doc_id, g FROM (SELECT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i : array_to_string(w[i:i+4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g FROM words)),
sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY 1),
pairs AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM grams x JOIN grams y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(doc_id, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT reach.doc_id, ways.b FROM reach JOIN ways ON reach.other = ways.a)
SELECT r.doc_id, coalesce(max(n), 0) AS n_shingles, min(other) AS component_id FROM reach r LEFT JOIN sizes s ON r.doc_id = s.doc_id GROUP BY r.doc_id"""


def oracle_sql() -> dict[str, str]:
    """The operators that SQL can express; the others are tested against brute force, round trips and held-out labels."""
    return {"op7_line_dedup": LINE_DEDUP_SQL, "op9_jaccard_join": JACCARD_SQL}
