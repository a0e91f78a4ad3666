"""The corpus queries with production parameters, each over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, language, token_files
from .decontaminate import contained_items
from .license_scan import PHRASES, TEMPLATES, _words, names, scan_licenses, word_set
from .line_dedup import dedup_lines
from .lm import in_training, score_texts
from .near_dup import near_duplicates
from .quality import COUNTS, judge_quality
from .sharding import assign_shards

#: The shared vocabulary file of the two token queries.
VOCABULARY = "word_bpe_49k.json"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from provtrail import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contained_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return assign_shards(table(spark, sf_dir, "documents"), shards=16, with_text=False)


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = bpe.round_trip(table(spark, sf_dir, "documents"), vocabulary_path())
    ids = F.array_join(F.col("ids").cast("array<string>"), " ")
    return both.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(ids, 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def op5_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), threshold=0.85)


def op6_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scores = score_texts(docs, in_training(F.col("doc_id")))
    return scores.select("doc_id", (~in_training(F.col("doc_id"))).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = language.fit(docs.where(~language.held_out(F.col("doc_id"))))
    found = language.identify(docs, model)
    return found.select("doc_id", language.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_quality(table(spark, sf_dir, "documents")).select("doc_id", *COUNTS, "base_failed", "kept", "quality")


def op10_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    files = token_files.write_files(table(spark, sf_dir, "documents"), vocabulary_path(), end_id=1)
    return token_files.digest_files(files)


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_decontaminate,
        op2_sharding,
        op3_bpe,
        op4_license_scan,
        op5_near_dup,
        op6_lm_score,
        op7_language,
        op8_quality,
        op9_line_dedup,
        op10_token_files,
    )
}

_AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_ALNUM = r"list_filter(regexp_split_to_array(translate(coalesce(text, ''), " + _AZ + r"), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"
_SHINGLES = (
    "list_distinct(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))"
    " WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END)"
)

OP1_SQL = f"""
WITH d AS (SELECT DISTINCT doc_id, unnest({_SHINGLES}) AS s FROM (SELECT doc_id, {_ALNUM} AS w FROM documents WHERE doc_id IS NOT NULL)),
b AS (SELECT item_id, {_SHINGLES} AS ss FROM (SELECT item_id, {_ALNUM} AS w FROM benchmark WHERE item_id IS NOT NULL)),
i AS (SELECT item_id, len(ss) AS n_item, unnest(ss) AS s FROM b)
SELECT doc_id, item_id, n_item::BIGINT AS n_item, count(*)::BIGINT AS n_shared, count(*) / n_item::DOUBLE AS containment
FROM d JOIN i USING (s) GROUP BY doc_id, item_id, n_item HAVING count(*) >= 0.8 * n_item - 1e-9
"""

OP9_SQL = f"""
WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents),
k AS (SELECT doc_id, line, pos, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), {_AZ}) AS key FROM l),
f AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
m AS (SELECT k.doc_id, line, pos, keeper IS NOT NULL AND keeper <> k.doc_id AS gone FROM k LEFT JOIN f ON k.key = f.key)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (WHERE gone))::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""

_PLACES = "flatten([" + ", ".join(
    "list_filter(range(1, len(w) + 1), lambda i: " + " AND ".join(f"w[i + {k}] = '{x}'" for k, x in enumerate(p.split(" "))) + ")" for p in PHRASES
) + "])"
_BASE = "list_distinct([l for l in [" + ", ".join(
    f"CASE WHEN contains(' ' || array_to_string(w, ' ') || ' ', ' {p} ') THEN '{label}' END" for p, label in PHRASES.items()
) + "] if l IS NOT NULL])"
_TEMPLATES = ", ".join(f"('{label}', {word_set(text)}, {names(label, text) or '[]::VARCHAR[]'}, {len(_words(text)) * 5 // 4})" for label, text in TEMPLATES)
_REACH = max(len(_words(text)) for _, text in TEMPLATES) * 5 // 4
_KNOWN = sorted({w for _, text in TEMPLATES for w in _words(text)})

OP4_SQL = f"""
WITH d AS (SELECT doc_id, {_ALNUM} AS w, text FROM documents),
b AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS text FROM d),
s AS (SELECT doc_id, {_ALNUM} AS w FROM b),
t(label, want, named, reach) AS (VALUES {_TEMPLATES}),
a AS (SELECT doc_id, list_zip(w, range(1, len(w) + 1)) AS z, w FROM d),
k AS (SELECT doc_id, unnest([struct_pack(x := p[1], near := w[p[2]:p[2] + {_REACH} - 1]) for p in z if list_contains({_KNOWN}, p[1])], recursive := true) FROM a),
o AS (SELECT doc_id, label, want, named, w AS block FROM s, t WHERE len(w) > 0
  UNION ALL SELECT doc_id, label, want, named, near[1:reach] FROM k JOIN (SELECT *, unnest(want) AS x FROM t) USING (x)),
m AS (SELECT doc_id, label, len(list_intersect(want, list_distinct(block))) / len(want)::DOUBLE AS score FROM o WHERE len(list_intersect(named, block)) = len(named)),
f AS (SELECT doc_id, list(DISTINCT label) AS more, max(score) AS best FROM m WHERE score >= 0.8 - 1e-9 GROUP BY doc_id),
p AS (SELECT doc_id, len(w)::BIGINT AS n_words, {_PLACES} AS places, {_BASE} AS base FROM d)
SELECT doc_id, n_words, len(places)::BIGINT AS n_base, list_min(places)::BIGINT - 1 AS first_word, list_max(places)::BIGINT - 1 AS last_word,
  array_to_string(list_sort(base), ',') AS base_labels,
  array_to_string(list_sort(list_distinct(list_concat(base, coalesce(more, [])))), ',') AS labels,
  CASE WHEN len(base) > 0 THEN 1.0 ELSE coalesce(best, 0.0) END::DOUBLE AS score
FROM p LEFT JOIN f USING (doc_id)
"""

ORACLES: dict[str, str] = {"op1_decontaminate": OP1_SQL, "op4_license_scan": OP4_SQL, "op9_line_dedup": OP9_SQL}
