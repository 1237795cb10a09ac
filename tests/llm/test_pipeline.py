"""The pipeline's stages against their rules, and its result as a whole."""

import collections

from pyspark.sql import functions as F

import corpus_pipeline
from autok.llm.common import new_path

SF = "/root/testdata/sf0.001"


def test_stages_take_effect_and_keep_clean_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "near_duplicates", "benchmark_leaks", "mixture", "shards"]
    seen = [docs]
    for name, stage in corpus_pipeline.STAGES:
        path = new_path(spark, name)
        out = stage(spark, seen[-1], SF)
        if name != "shards":
            assert out.columns == docs.columns
        out.write.parquet(path)
        seen.append(spark.read.parquet(path))
    n = [d.count() for d in seen]
    ids = [{r["doc_id"] for r in d.select("doc_id").collect()} for d in seen]
    assert n[1] >= 0.97 * n[0] and n[0] >= n[1] >= n[2] >= n[3] > 0.6 * n[0] and ids[4] <= ids[3]
    from autok.llm import decontam, ngram_join

    again = ngram_join.jaccard_components(seen[2], 5, 80).where("component_id <> doc_id").count()
    assert again == 0
    assert decontam.leaks(seen[3], spark.read.parquet(f"{SF}/benchmark.parquet")).count() == 0
    count = collections.Counter(r["shard"] for r in seen[5].select("shard").collect())
    assert n[5] == n[4] and max(count.values()) - min(count.values()) <= 1


def test_empty_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, SF).count() == 0, name


def test_stages_of_odd_rows(spark):
    """Null ids and texts, repeated rows, a very long text, and extra columns with names the stages might use."""
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    long = "un mot et deux mots " * 20_000
    rows = [(1, None, "en", None, 0), (2, "", None, "a", 0), (3, "12 !", "en", "a", 4), (None, "some words without an id", "en", "b", 24), (None, None, None, None, None), (4, long, "fr", "b", len(long)), (4, long, "fr", "b", len(long))]
    rows += [(10 + k, f"plain english words number {k} of a small set of texts that differ", "en", "c", 60) for k in range(6)] + [(30, "twin text of five words or more here", "en", "c", 1), (31, "twin text of five words or more here", "fr", None, 1)]
    docs = spark.createDataFrame(rows, schema)
    for c in ("key", "id", "n", "rep", "__id", "__row", "__gone", "size", "shard", "slot", "__source"):
        docs = docs.withColumn(c, F.lit(c))
    ids = lambda d: collections.Counter(r["doc_id"] for r in d.select("doc_id").collect())
    out = {name: stage(spark, docs, SF) for name, stage in corpus_pipeline.STAGES}
    assert all(out[n].columns == docs.columns for n in ("language", "near_duplicates", "benchmark_leaks", "mixture"))
    assert ids(out["language"]) == {None: 1, 4: 2, 30: 1, 31: 1} | {10 + k: 1 for k in range(6)}
    assert ids(out["near_duplicates"]) == {1: 1, 2: 1, 3: 1, None: 2, 4: 2, 30: 1} | {10 + k: 1 for k in range(6)}
    assert ids(out["benchmark_leaks"]) == ids(docs)
    assert set(ids(out["mixture"])) <= set(ids(docs)) and max(ids(out["mixture"]).values()) <= 6
    assert ids(out["shards"]) == ids(docs) and out["shards"].columns[-2:] == ["shard", "slot"] and out["shards"].columns.count("shard") == 1


def test_language_decides_what_the_mix_takes(spark):
    """The predicted language is the documents' language from its stage on, and each language of a source gets its share of the mix."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", F.when(F.col("doc_id") % 3 > 0, F.col("lang")).alias("lang"), "source", "n_chars")
    labelled = corpus_pipeline.language(spark, docs, SF).cache()
    assert docs.where("lang is null").count() > 100 and labelled.where("lang is null").count() == 0
    took = corpus_pipeline.mixture(spark, labelled, SF).cache()
    per = lambda d, *by: {tuple(r)[:-1]: r["count"] for r in d.groupBy(*by).count().collect()}
    held, taken, of_source, all_taken = per(labelled, "source", "lang"), per(took, "source", "lang"), per(labelled, "source"), per(took, "source")
    assert len(held) > len(of_source)
    for (source, lang), n in held.items():
        assert abs(taken.get((source, lang), 0) - n * all_taken[source,] / of_source[source,]) <= 2, (source, lang)
    without = corpus_pipeline.mixture(spark, docs, SF)
    assert per(without, "doc_id") != per(took, "doc_id")


def test_shingles_need_little_beside_the_text(spark):
    from autok.llm import ngram_join as ng

    assert sum(p.nbytes for p in ng._up_down(1)) < 20e6
    import tracemalloc

    texts = [" ".join(f"w{i * 31 % 9973}x{k}" for i in range(150)) for k in range(1500)]
    tracemalloc.start()
    ng.shingle_sets(texts[: ng._CHARS // len(texts[0])], 5)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 60e6
