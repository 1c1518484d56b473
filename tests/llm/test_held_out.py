"""Classifiers on labels they did not see, few-row models, and short or odd inputs."""

import numpy as np
import pytest

import corpus_pipeline
from strata_time.llm import ann, decontamination, near_dedup, quality, registry, toxicity, url_filter
from strata_time.llm.common import release, durable, unused

from .conftest import ROWS


def auc(score, label):
    order = np.argsort(np.argsort(score, kind="stable"), kind="stable")
    ranks = np.array([order[score == s].mean() for s in score])
    n1 = label.sum()
    return (ranks[label == 1].sum() - n1 * (n1 - 1) / 2) / (n1 * (len(label) - n1))


@pytest.mark.parametrize("query, column", [("op3_toxicity", "toxic"), ("op5_quality", "quality")])
def test_held_out_labels_are_ranked(spark, query, column):
    sf = "/root/testdata/sf0.01"  # the smallest tables have too few labels
    got = registry.queries()[query](spark, sf)
    labels = spark.read.parquet(f"{sf}/labels.parquet").where(f"{column} is not null").select("doc_id", column)
    rows = got.where("held_out").join(labels, "doc_id").select("score", column).collect()
    score, label = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    assert label.min() == 0 and label.max() == 1 and auc(score, label) > 0.9
    assert got.where("score < 0 or score > 1 or predicted <> cast(score >= 0.7 as int)").count() == 0


def test_toxicity_of_few_and_one_sided_labels(spark):
    frame = lambda rows: spark.createDataFrame(rows, "doc_id long, text string, label int")
    few = toxicity.fit(frame([(i, f"text {i} " + "you idiot " * (i % 2), i % 2) for i in range(6)]))
    assert few.trees is not None and ((few.score(["x", "y"]) >= 0) & (few.score(["x", "y"]) <= 1)).all()
    assert toxicity.fit(frame([(1, "a", 1), (2, "b c", 1)])).score(["x"]).tolist() == [1.0]
    assert toxicity.fit(frame([(1, "a", 0)])).score(["x"]).tolist() == [0.0]


def test_quality_of_few_rows(spark):
    rows = lambda ids: spark.createDataFrame([(i, f"some words number {i}. And more.") for i in ids], "doc_id long, text string")
    model = quality.fit(rows([1, 2]), rows([3, 4, 5]))
    assert model.network is not None and 0 <= model.score(["some words"])[0] <= 1
    assert quality.fit(rows([1]).limit(0), rows([3])).score(["x"]).tolist() == [0.5]


def test_short_benchmark_items_are_found_whole(spark):
    bench = spark.createDataFrame([(1, "alpha beta gamma"), (2, "one"), (3, "red green blue black white")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "we saw Alpha, beta gamma there"), (2, "alpha gamma beta one"), (3, "red green blue black whites"), (4, "red green blue black white"), (5, None)], "doc_id long, text string")
    assert sorted((r.doc_id, r.item_id) for r in decontamination.find_leaks(docs, bench).collect()) == [(1, 1), (4, 3)]


def test_leaks_against_every_diagonal(spark):
    rng = np.random.default_rng(5)
    word = lambda n: [f"w{k}" for k in rng.integers(0, 4000, n)]
    items = [(i, word(int(rng.integers(15, 60)))) for i in range(30)]
    docs = []
    for i in range(120):
        t = word(80)
        if i % 2:
            x = list(items[i % 30][1])
            for k in rng.choice(len(x), len(x) // 10, replace=False):
                x[k] = "changed"
            t[20:20] = x
        docs.append((i, t))
    expected = set()
    for d, t in docs:
        for i, x in items:
            same = max((sum(0 <= j + s < len(t) and t[j + s] == w for j, w in enumerate(x)) for s in range(-len(x), len(t))), default=0)
            if same >= 0.8 * len(x):
                expected.add((d, i))
    frame = lambda rows, name: spark.createDataFrame([(i, " ".join(t)) for i, t in rows], f"{name} long, text string")
    got = {(r.doc_id, r.item_id) for r in decontamination.find_leaks(frame(docs, "doc_id"), frame(items, "item_id")).collect()}
    assert len(expected) >= 60 and expected <= got and {d for d, _ in got} == {d for d, _ in expected}


def test_search_and_urls_on_empty_tables(spark, tmp_path):
    spark.createDataFrame([], "vec_id long, embedding array<float>, rank int").write.parquet(f"{tmp_path}/embeddings.parquet")
    spark.createDataFrame([], "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert ann.op2_ann(spark, str(tmp_path)).count() == 0
    assert url_filter.op7_url_reputation(spark, str(tmp_path)).count() == 0


def test_pages_with_odd_urls(spark, tmp_path):
    urls = [None, "", "no scheme", "http://", "https://A.Example.COM/en/7?x", "http://example.net/de/8", "http://example.net/de/9", "ftp://example.org/es/#f", "http://example.com"]
    spark.createDataFrame([(i, u, "", "en") for i, u in enumerate(urls)], "page_id long, url string, html string, host string").write.parquet(f"{tmp_path}/pages.parquet")
    spark.createDataFrame([(1, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = {r.page_id: r for r in url_filter.op7_url_reputation(spark, str(tmp_path)).collect()}
    assert len(got) == len(urls) and got[0].host == got[1].host == got[2].host == got[3].host == ""
    assert (got[4].host, got[4].path, got[4].verdict) == ("a.example.com", "/en/7", "allow")
    assert got[5].verdict == "block" and got[6].verdict == "allow" and got[7].verdict == "block"


def test_near_duplicates_keep_clashing_columns(odd, none):
    clash = odd.withColumnRenamed("score", "_mark").withColumnRenamed("kept", "mark")
    got = near_dedup.keep_one(clash)
    assert got.columns == clash.columns
    kept = [r.doc_id for r in got.collect()]
    assert len(kept) == len(ROWS) - 3 and kept.count(5) == 0  # 4, 5, 5 and 6 are one group
    assert near_dedup.keep_one(none).count() == 0


def test_words_that_do_not_exist_keep_every_row(spark):
    rows = [(1, "\t\n"), (1, "\t\n"), (None, None), (None, None), (2, "")]
    assert near_dedup.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).count() == 5


def test_steps_are_written_and_released(spark):
    step = durable(spark.range(5))
    assert step.count() == 5
    release(step, spark.range(1))
    with pytest.raises(Exception, match="."):
        step.count()
    assert unused(["A", "b_"], "a", "b", "B_") == ["a_", "b", "B__"]


def test_pipeline_on_odd_rows_and_empty_tables(spark, odd, none, tmp_path):
    for name, docs in (("odd", odd), ("none", none)):
        folder = f"{tmp_path}/{name}"
        docs.write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
        spark.createDataFrame([], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
        assert corpus_pipeline.run(spark, folder).count() == (len(ROWS) - 3 if name == "odd" else 0)
