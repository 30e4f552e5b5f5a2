"""One query for each operator over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sharding
from .common import ASCII_LOWER, ASCII_UPPER, crc_mod, table
from .decontaminate import contaminated_passages
from .fingerprints import as_hex, near_duplicate_groups
from .kdsearch import top_inner_products
from .langid import identify_languages
from .licenses import PHRASES, scan_licenses
from .mixing import mix_sources
from .secrets import ASSIGN, KINDS, scan_secrets, written
from .toxicity import score_toxicity
from .urls import Rule, filter_urls

#: The rules of the URL filter.
RULES = [Rule("block", "com", "/en/"), Rule("allow", "example.com", "/en/7"), Rule("allow", "net", "/de/"), Rule("block", "example.net", "/de/8"), Rule("block", "org", "/es/")]


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"))


def op2_identify_languages(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = crc_mod(F.col("doc_id"), 4) == 2
    return identify_languages(table(spark, sf_dir, "documents"), usable=~held_out, keep=["doc_id", held_out.alias("held_out")])


def op3_top_inner_products(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_inner_products(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = near_duplicate_groups(table(spark, sf_dir, "documents"))
    return groups.select("doc_id", as_hex().alias("fingerprint"), F.col("component").alias("component_id"), "n_prints")


def op5_filter_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return filter_urls(table(spark, sf_dir, "pages"), RULES)


def op6_scan_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    scanned = scan_secrets(table(spark, sf_dir, "documents"))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return scanned.select("doc_id", count(0), count(1), count(2), F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.col("spans")).alias("spans"))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated_passages(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_place_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.place(table(spark, sf_dir, "documents").select("doc_id"))


def op9_score_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), usable=crc_mod(F.col("doc_id"), 5) != 0)
    return scored.select("doc_id", (crc_mod(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op10_scan_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


def base_of_op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op5: host, path and rule."""
    return op5_filter_urls(spark, sf_dir).select("page_id", "host", "path", "rule")


def base_of_op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op6: the fixed patterns' spans."""
    return op6_scan_secrets(spark, sf_dir).drop("spans")


def base_of_op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op10: words and fixed phrases."""
    return op10_scan_licenses(spark, sf_dir).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = [op1_mix_sources, op2_identify_languages, op3_top_inner_products, op4_near_duplicates, op5_filter_urls, op6_scan_secrets, op7_decontaminate, op8_place_shards, op9_score_toxicity, op10_scan_licenses, pipeline, base_of_op5, base_of_op6, base_of_op10]
    return {q.__name__: q for q in every}


def lower_sql(text: str) -> str:
    return f"translate({text}, '{ASCII_UPPER}', '{ASCII_LOWER}')"


def rules_sql() -> str:
    """Host, path and the longest rule that fits."""
    cases = " ".join(f"WHEN (host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}') THEN '{r.text}'" for r in sorted(RULES, key=lambda r: (-len(r.text), r.text)))
    part = lambda i: f"coalesce(regexp_extract(url, '^.*?://([^/?#]*)([^?#]*)', {i}, 's'), '')"
    return f"SELECT page_id, host, path, CASE {cases} END AS rule FROM (SELECT page_id, {lower_sql(part(1))} AS host, {part(2)} AS path FROM pages)"


def spans_sql() -> str:
    """Starts by running lengths of what stands between matches and of the matches."""
    quoted = [p.replace("'", "''") for p in (ASSIGN, r"AKIA[A-Z0-9]+", r"[0-9a-f]+")]
    lists, spans = [], []
    for k, (p, group, least) in enumerate(zip(quoted, (2, 0, 0), (12, 18, 16), strict=True)):
        lists.append(f"list_transform(regexp_split_to_array(t, '{p}'), lambda x: length(x)) AS gap{k}, list_transform(regexp_extract_all(t, '{p}'), lambda x: length(x)) AS hit{k}, list_transform(regexp_extract_all(t, '{p}', {group}), lambda x: length(x)) AS part{k}")
        start = f"coalesce(list_sum(gap{k}[1:i]), 0)::BIGINT + coalesce(list_sum(hit{k}[1:i - 1]), 0)::BIGINT"
        spans.append(f"list_transform(list_filter(range(1, len(hit{k}) + 1), lambda i: part{k}[i] >= {least}), lambda i: {{'s': {start}, 'k': {k}, 'e': {start} + hit{k}[i]}})")
    names = "['assign', 'access', 'hex']"
    return (
        f"SELECT doc_id, len(s0) AS n_assign, len(s1) AS n_access, len(s2) AS n_hex, sha256(array_to_string(list_transform(list_sort(s0 || s1 || s2), lambda x: {names}[x.k + 1] || ':' || x.s || ':' || x.e), ',')) AS base_sha256 "
        f"FROM (SELECT doc_id, {', '.join(f'{x} AS s{k}' for k, x in enumerate(spans))} FROM (SELECT doc_id, {', '.join(lists)} FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents)))"
    )


def phrases_sql() -> str:
    """Places of the phrases in the list of words."""
    places = []
    for phrase, label in PHRASES.items():
        ws = phrase.split()
        stand = " AND ".join(f"w[i + {k}] = '{x}'" for k, x in enumerate(ws, 1))
        places.append(f"list_transform(list_filter(range(0, greatest(len(w) - {len(ws) - 1}, 0)), lambda i: {stand}), lambda i: {{'at': i, 'label': '{label}'}})")
    words = r"regexp_extract_all(" + lower_sql("coalesce(text, '')") + r", '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
    return (
        "SELECT doc_id, n_words, len(p) AS n_base, list_min(list_transform(p, lambda x: x.at)) AS first_word, list_max(list_transform(p, lambda x: x.at)) AS last_word, "
        "array_to_string(list_sort(list_distinct(list_transform(p, lambda x: x.label))), ',') AS base_labels "
        f"FROM (SELECT doc_id, len(w) AS n_words, {' || '.join(places)} AS p FROM (SELECT doc_id, {words} AS w FROM documents))"
    )


def oracle_sql() -> dict[str, str]:
    """Of the others: 1 depends on draws, 2 and 9 are learned, 4 needs XXH64, 7 is tested against brute force; 5, 6, 10 have SQL for their base columns."""
    return {
        "base_of_op5": rules_sql(),
        "base_of_op6": spans_sql(),
        "base_of_op10": phrases_sql(),
        "op3_top_inner_products": """
WITH ints AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)) AS v FROM embeddings
              WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score FROM ints q JOIN ints c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v) WHERE q.vec_id % 20 = 0)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS "rank", vec_id, score
FROM scored QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 20""",
        "op8_place_shards": sharding.place_sql(),
    }
