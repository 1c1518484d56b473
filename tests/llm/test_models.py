"""Classifiers, search and URL filtering on small and odd inputs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from strata_time.llm import ann, language_id, learning, quality, registry, toxicity, url_filter

from .conftest import ROWS


def test_isotonic_is_the_best_monotone_fit():
    x, y = learning.isotonic(np.array([1.0, 2, 3, 4]), np.array([0.0, 1, 0, 1]))
    assert np.interp([1, 2, 3, 4], x, y).tolist() == [0, 0.5, 0.5, 1]


def test_boosted_trees_learn_an_interaction():
    rng = np.random.default_rng(0)
    x = rng.random((800, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    assert ((learning.BoostedTrees().fit(x[:600], y[:600]).margin(x[600:]) > 0) == y[600:]).mean() > 0.9


def test_language_of_held_out_texts(spark, sf):
    got = registry.queries()["op1_language_id"](spark, sf)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang")
    held = got.join(docs, "doc_id").where("held_out and lang is not null").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")).alias("a")).first().a
    assert held > 0.9 and got.count() == docs.count()


def test_ngram_counts_add_up_over_pieces(monkeypatch):
    text = "Ünïted words, and 12 more " * 40
    whole = language_id.ngram_counts([text], 1024)
    monkeypatch.setattr(language_id, "_PIECE", 200)
    assert abs(language_id.ngram_counts([text], 1024).sum() - whole.sum()) <= 12 * (len(text) // 200)


def test_language_odd_rows(odd, none):
    model = language_id.fit(odd)
    got = language_id.identify(odd, model).collect()
    assert len(got) == len(ROWS)
    assert all(r.lang_pred == "und" and r.score == 0 for r in got if r.doc_id in (1, 2, 3))
    assert language_id.fit(none).predict(["x"])[0] == ["und"]
    assert language_id.identify(none, model).count() == 0


def test_toxic_features_see_through_obfuscation():
    plain = toxicity.features("you are an idiot", {})
    hidden = toxicity.features("you are an 1d1ot", {})
    spaced = toxicity.features("you are an i d i o t ok", {})
    assert plain[1] == 1 and plain[8] == 1 and hidden[9] >= 1 and spaced[9] >= 1


def test_toxic_features_see_marks_in_runs_spaced_ends_and_long_texts():
    for text in ("i--d--i--o--t", "id__iot", "you id**iot", "i d i o t", "d é b i l e", "i.d.i.o.t"):
        assert toxicity.features(text, {})[9] >= 1, text
    assert toxicity.features("a well-known state of the art 3 4 5 6", {})[9] == 0
    long = toxicity.features("word " * 450_000 + "nooooo", {})
    assert long[16] > 0


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 9)], "doc_id long, toxic int")
    model = toxicity.fit(toxicity.training_rows(odd, labels))
    assert toxicity.score(odd, model).count() == len(ROWS)
    kept = toxicity.drop_toxic(odd, labels)
    assert kept.columns == odd.columns and kept.count() == len(ROWS)  # too few labels: nothing is rejected
    assert toxicity.score(none, model).count() == 0


def test_prior_of_a_known_mixture():
    rng = np.random.default_rng(1)
    p, n = rng.normal(2, 1, 4000), rng.normal(-2, 1, 4000)
    assert abs(quality.estimate_prior(p[:2000], np.concatenate([p[2000:3200], n[:800]])) - 0.6) < 0.08


def test_non_negative_gradient_turns_when_the_negative_part_is_below_zero():
    is_p = np.array([True, True, False, False])
    f = np.array([3.0, 3, -5, -5])
    turned = quality.non_negative_gradient(is_p, 0.9)(f)
    assert (turned[2:] < 0).all() and (turned[:2] > 0).all()


def test_quality_odd_rows(odd, none):
    model = quality.fit(odd, none)
    got = quality.score(odd, model).collect()
    assert len(got) == len(ROWS) and all(r.score == 0.5 and r.predicted == 0 for r in got)
    assert quality.score(none, model).count() == 0


def exact(x, ids, own, k):
    s = x @ x[own]
    s[ids == ids[own]] = -np.inf
    order = [i for i in np.lexsort((ids, -s)) if s[i] > -np.inf][:k]
    return ids[order].tolist()


def test_search_recall_ties_and_copies(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(400, 12)).astype(np.float32)
    x[40:90] = x[0]  # copies: ties go to smaller ids
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000, None), (1020, [0.0] * 12), (1040, [float("nan")] * 12), (1060, [1.0, None] * 6), (None, [1.0] * 12), (1080, [1.0])]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 20 == 0).toPandas()
    assert set(got.query_id) == set(range(0, 400, 20))
    hits = []
    for q, g in got.groupby("query_id"):
        g = g.sort_values("rank")
        want = exact(x.astype(float), np.arange(400), q, 20)
        assert g["rank"].tolist() == list(range(1, 21)) and q not in set(g.vec_id)
        assert np.allclose(g.score, x.astype(float)[g.vec_id] @ x[q].astype(float))
        assert list(zip(-g.score, g.vec_id)) == sorted(zip(-g.score, g.vec_id))
        hits.append(len(set(want) & set(g.vec_id)) / 20)
        if q in (0, 40, 60, 80):
            assert g.vec_id.tolist() == want
    assert np.mean(hits) >= 0.9


def test_search_ties_of_many_different_vectors_go_to_smaller_ids(spark):
    rows = [(i, [1.0] + [float(i >> b & 1) for b in range(7)]) for i in range(128)]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") == 0, ann.Search(probed=1.0)).collect()
    assert [r.vec_id for r in sorted(got, key=lambda r: r["rank"])] == list(range(1, 21))


def test_search_misses_none_of_the_nearest(spark):
    """Lengths that differ widely, and queries away from the rows: the centroids nearest to a query say little."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(1500, 24)) * rng.lognormal(0, 1.2, (1500, 1))
    x[::20] = np.roll(x[::20], 5, axis=1) + 4
    x = x.astype(np.float32)
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = ann.search(rows, F.col("vec_id") % 20 == 0).toPandas().sort_values("rank")
    for q, g in got.groupby("query_id"):
        assert g.vec_id.tolist() == exact(x.astype(float), np.arange(1500), q, 20)


def test_search_few_rows(spark):
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5]), (20, [0.0, 1.0])], "vec_id long, embedding array<float>")
    got = ann.search(few, F.col("vec_id") % 20 == 0).collect()
    assert [(r.query_id, r["rank"], r.vec_id) for r in sorted(got, key=lambda r: (r.query_id, r["rank"]))] == [(0, 1, 1), (0, 2, 20), (20, 1, 1), (20, 2, 0)]
    assert ann.search(few.where("false"), F.col("vec_id") % 20 == 0).count() == 0


URLS = [
    ("HTTP://User@A.Example.COM:80/en/7x?y", "user@a.example.com:80", "/en/7x", None),
    ("https://b.example.com/en/71#x", "b.example.com", "/en/71", "example.com/en/7"),
    ("https://b.example.com/en/1", "b.example.com", "/en/1", "com/en/"),
    ("http://example.net/de/81", "example.net", "/de/81", "example.net/de/8"),
    ("http://notexample.net/de/81", "notexample.net", "/de/81", "net/de/"),
    ("no scheme", "", "", None),
    (None, "", "", None),
    ("x://h?a://b/c", "h", "", None),
]


def test_urls_and_rules(spark):
    rows = [(i, u) for i, (u, *_) in enumerate(URLS)]
    got = {r.page_id: r for r in url_filter.judge(spark.createDataFrame(rows, "page_id long, url string"), spark.createDataFrame([], "page_id long, bad int")).collect()}
    for i, (_, host, path, rule) in enumerate(URLS):
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule)
    assert got[3].verdict == "block" and got[4].verdict == "allow" and got[5].verdict == "allow"


def test_reputation_shrinks_few_labels(spark):
    pages, bad = [], []
    for i in range(300):
        host = "bad.site.org" if i < 40 else "few.site.org" if i == 40 else f"h{i % 7}.good.org"
        pages.append((i, f"http://{host}/x"))
        bad.append((i, 1 if i <= 40 else int(i % 23 == 0)))
    got = url_filter.judge(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(bad, "page_id long, bad int"), rules=()).select("host", "verdict").distinct().collect()
    verdict = {r.host: r.verdict for r in got}
    assert verdict["bad.site.org"] == "block" and all(v == "allow" for h, v in verdict.items() if h.endswith("good.org"))


def test_hosts_without_labels_follow_domain_suffix_and_web(spark):
    hosts = {f"h{i}.bad.zz": 1 for i in range(10)} | {f"h{i}.good.org": 0 for i in range(30)}
    pages = [(100 * j + k, f"http://{h}/x") for j, h in enumerate(hosts) for k in range(20)]
    outcomes = [(i, bad) for (i, _), bad in zip(pages, [b for b in hosts.values() for _ in range(20)])]
    new = {"new.bad.zz": ("domain", "block"), "new.other.zz": ("suffix", "block"), "new.good.org": ("domain", "allow"), "new.other.org": ("suffix", "allow"), "new.other.xx": ("web", "allow")}
    pages += [(-1 - i, f"http://{h}/x") for i, h in enumerate(new)]
    judge = lambda known: {r.host: r for r in url_filter.judge(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(known, "page_id long, bad int"), rules=()).collect()}
    got = judge(outcomes)
    assert {h: (got[h].basis, got[h].verdict) for h in new} == new
    assert all((got[h].basis, got[h].verdict) == ("host", "block" if bad else "allow") for h, bad in hosts.items())
    assert judge([(i, 1) for i, _ in outcomes])["new.other.xx"].verdict == "block"


@pytest.mark.parametrize("name", ["op4_secret_ownership", "op7_url_reputation", "op10_near_dedup"])
def test_queries_match_sql(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf)
    want = duck.sql(registry.oracle_sql()[name])
    columns = sorted(got.columns)
    assert sorted(want.columns) == columns
    order = [want.columns.index(c) for c in columns]
    assert sorted(map(repr, (tuple(r[c] for c in columns) for r in got.collect()))) == sorted(map(repr, (tuple(r[i] for i in order) for r in want.fetchall())))
