"""The pipeline on a small corpus with planted cases."""

import random

import numpy as np

import corpus_pipeline
from strata_time.llm import sentencepiece_codec


def test_pipeline_on_planted_cases(spark, tmp_path):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 9)))
    text = lambda n: " ".join(word() for _ in range(n))
    docs, labels = [], []
    for i in range(240):
        toxic = i % 4 == 0 and i < 160
        t = text(60) + (" you stupid worthless idiot and moron, you scum " if toxic else " ") + text(20)
        docs.append((i, t, "en", f"s{i % 5}", len(t)))
        if i < 200:
            labels.append((i, 1, int(toxic)))
    bench = text(40)
    docs += [(300, docs[201][1] + " x", "en", "s1", 0), (301, text(30) + " " + bench + " " + text(30), "en", "s1", 0), (302, "token = Qw3Er5Ty7Ui9Op1As2Df4 " + text(40), "en", "s2", 0), (303, None, None, None, None), (304, "", "en", "s1", 0)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, bench)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {r.doc_id: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    clean = {i for i in range(240) if not (i % 4 == 0 and i < 160)}
    assert clean <= set(got) and not ({i for i in range(0, 160, 4)} & set(got))
    assert 300 not in got and 301 not in got and 303 in got and 304 in got
    codec = sentencepiece_codec.Codec(sentencepiece_codec.model_bytes())
    assert all(codec.decode(np.array(got[i].token_ids)) == docs[i][1] for i in list(clean)[:5])
    assert "Qw3Er5Ty7" not in codec.decode(np.array(got[302].token_ids))
    assert len(corpus_pipeline.STAGES) == 5
