"""Registered queries of the training-data operators, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from farspread.llm import (
    chunk_dedup,
    decontaminate,
    exact_dedup,
    language,
    line_dedup,
    minhash_join,
    mixing,
    quality,
    suffix_dedup,
    toxicity,
)


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _docs(spark, sf_dir)
    return toxicity.score(docs, toxicity.train(docs, _labels(spark, sf_dir)))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.repeated_lines(_docs(spark, sf_dir), alone=line_dedup.ALONE)


def op7_chunk_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chunk_dedup.repeated_chunks(_docs(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_classes(_docs(spark, sf_dir)).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    hits = decontaminate.phrase_hits(_docs(spark, sf_dir), items)
    return hits.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def op4_minhash_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash_join.near_classes(_docs(spark, sf_dir)).select("doc_id", "n_shingles", "component_id", "kept")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _docs(spark, sf_dir)
    return quality.score(docs, quality.train(docs, _labels(spark, sf_dir)))


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(_docs(spark, sf_dir)).select("doc_id", "held_out", "lang_pred", "score")


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_docs(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken", "copies", "source")


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.repeated_bytes(_docs(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_toxicity": op1_toxicity,
    "op2_line_dedup": op2_line_dedup,
    "op3_exact_dedup": op3_exact_dedup,
    "op4_minhash_join": op4_minhash_join,
    "op5_quality": op5_quality,
    "op6_mixing": op6_mixing,
    "op7_chunk_dedup": op7_chunk_dedup,
    "op8_language": op8_language,
    "op9_decontamination": op9_decontamination,
    "op10_suffix_dedup": op10_suffix_dedup,
}

ORACLES: dict[str, str] = {
    "op2_line_dedup": r"""
WITH l AS (
  SELECT doc_id AS d, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
h AS (SELECT d, lines, list_filter(range(len(lines)), lambda j: trim(lines[j + 1], ' ') <> '') AS solid FROM l),
win AS (SELECT *, unnest(range(len(lines) - 1)) AS i FROM h),
near AS (
  SELECT *, list_max(list_filter(solid, lambda j: j < i)) AS before, list_min(list_filter(solid, lambda j: j > i)) AS after,
         list_contains(solid, i) OR list_contains(solid, i + 1) AS own FROM win),
run AS (
  SELECT d, lines, i AS a, i + 2 AS z FROM near WHERE own
  UNION ALL SELECT d, lines, before, i + 2 FROM near WHERE NOT own AND before IS NOT NULL
  UNION ALL SELECT d, lines, i, after + 1 FROM near WHERE NOT own AND after IS NOT NULL
  UNION ALL SELECT d, lines, p, p + 1 FROM (SELECT d, lines, unnest(solid) AS p FROM h)
  WHERE len(regexp_extract_all(lines[p + 1], '[^\x20\x09-\x0D]+')) >= 50),
nth AS (SELECT d, a, z, row_number() OVER (PARTITION BY lines[a + 1:z] ORDER BY d, a) AS r FROM run),
gone AS (SELECT DISTINCT d, unnest(range(a, z)) AS p FROM nth WHERE r > 1),
n AS (SELECT d, count(*) AS n, list(p) AS ps FROM gone GROUP BY 1)
SELECT l.d AS doc_id, CAST(len(lines) AS BIGINT) AS n_lines, coalesce(n.n, 0) AS n_removed,
       sha256(coalesce(array_to_string(list_transform(list_filter(range(len(lines)), lambda i: NOT list_contains(coalesce(ps, []), i)), lambda i: lines[i + 1]), chr(10)), '')) AS kept_sha256
FROM l LEFT JOIN n USING (d)
""",
    "op3_exact_dedup": """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
""",
    "op4_minhash_join": r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                    '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS (
  SELECT DISTINCT doc_id, hash(array_to_string(w[i:i + 4], ' ')) AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
same AS (SELECT doc_id, n, min(doc_id) OVER (PARTITION BY n, k) AS rep
         FROM (SELECT doc_id, count(*) AS n, bit_xor(s) AS k, sum(s::HUGEINT) AS z FROM sh GROUP BY 1)),
rsh AS (SELECT sh.doc_id, s, n.n FROM sh JOIN n USING (doc_id) WHERE doc_id IN (SELECT rep FROM same)),
link AS (
  SELECT x.doc_id AS a, y.doc_id AS b FROM rsh x JOIN rsh y ON x.s = y.s AND x.doc_id < y.doc_id
  GROUP BY x.doc_id, y.doc_id, x.n, y.n HAVING 100 * count(*) >= 85 * (x.n + y.n - count(*))),
edge AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT rep AS a, rep AS b FROM same UNION SELECT reach.a, edge.b FROM reach JOIN edge ON reach.b = edge.a),
comp AS (SELECT a AS rep, min(b) AS component_id FROM reach GROUP BY 1)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(comp.component_id, w.doc_id) AS component_id,
       w.doc_id = coalesce(comp.component_id, w.doc_id) AS kept
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN same USING (doc_id) LEFT JOIN comp USING (rep)
""",
    "op9_decontamination": r"""
WITH dw AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
iw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                     '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
win AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i:i + least(10, len(w)) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i FROM iw WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM win),
dwin AS (
  SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, sizes WHERE len(w) >= n)),
hit AS (SELECT d.doc_id, d.i, d.n, win.item_id FROM dwin d JOIN win USING (n, g)),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM hit) GROUP BY 1),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS s
        FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY 1)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN words USING (doc_id) LEFT JOIN its USING (doc_id)
""",
}
