"""The pipeline's stages one by one, and whole, on a small corpus with planted cases."""

import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from seedrank.llm import queries


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    rng = random.Random(1)
    syllables = {"en": "the ing tion er and of wh st", "de": "sch ung heit der ein lich keit auf"}

    def text(lang, n):
        return " ".join("".join(rng.choice(syllables[lang].split()) for _ in range(rng.randint(1, 4))) for _ in range(n))

    item = text("en", 40)
    rows = [(i, text("en" if i % 2 else "de", rng.randint(30, 90)), "en" if i % 2 else "de", f"s{i % 3}") for i in range(120)]
    rows += [(200, rows[5][1], "en", "s0"), (201, rows[5][1] + " ", "en", "s1"), (202, f"{text('en', 30)} {item} {text('en', 30)}", "en", "s2"), (203, None, "en", "s0"), (204, "123 456", "de", "s0"), (205, "", None, None)]
    path = str(tmp_path_factory.mktemp("corpus"))
    spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def test_stages(spark, corpus):
    docs = spark.read.parquet(f"{corpus}/documents.parquet")
    step = dict(corpus_pipeline.STAGES)
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "near_dedup", "decontaminate", "mix", "shard"]
    kept = step["language_id"](spark, docs, corpus)
    assert ids(docs) - ids(kept) == {203, 204, 205} and kept.columns == docs.columns
    once = step["near_dedup"](spark, kept, corpus)
    assert ids(kept) - ids(once) == {200, 201} and once.columns == docs.columns
    clean = step["decontaminate"](spark, once, corpus)
    assert ids(once) - ids(clean) == {202} and clean.columns == docs.columns
    mixed = step["mix"](spark, clean, corpus)
    assert mixed.columns == docs.columns and mixed.groupBy("doc_id").count().agg(F.max("count")).first()[0] <= 2
    placed = step["shard"](spark, mixed, corpus)
    assert placed.count() == mixed.count() and {"slot", "shard"} <= set(placed.columns)


def test_rows_without_or_with_one_id(spark, corpus):
    """Null and repeated ids: a stage judges each row by its own text and loses or multiplies none."""
    docs = spark.read.parquet(f"{corpus}/documents.parquet").filter("doc_id < 20")
    odd = docs.filter("doc_id < 6").withColumn("doc_id", F.lit(None).cast("long")).union(docs.filter("doc_id between 6 and 11").withColumn("doc_id", F.lit(7).cast("long")))
    leak = spark.read.parquet(f"{corpus}/documents.parquet").filter("doc_id = 202").withColumn("doc_id", F.lit(None).cast("long"))
    step = dict(corpus_pipeline.STAGES)
    twice = odd.union(odd)
    once = step["near_dedup"](spark, twice, corpus)
    assert sorted(r["text"] for r in once.collect()) == sorted(r["text"] for r in odd.collect())
    clean = step["decontaminate"](spark, odd.union(leak), corpus)
    assert sorted(r["text"] for r in clean.collect()) == sorted(r["text"] for r in odd.collect())
    many = step["mix"](spark, twice, corpus).groupBy("text").count().collect()
    assert max(r["count"] for r in many) <= 4 and len(many) <= 12
    assert step["mix"](spark, twice, corpus).columns == docs.columns


def test_run_and_registration(spark, corpus):
    out = queries.pipeline(spark, corpus)
    assert out.count() > 100 and out.filter("doc_id >= 200").count() == 0
    assert corpus_pipeline.ORACLE_SQL is None
    names = list(queries.queries())
    assert [sum(n.startswith(f"op{i}_") for n in names) for i in range(1, 11)] == [1] * 10 and "pipeline" in names
