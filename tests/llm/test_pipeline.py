"""The pipeline stage by stage: what each may and must change."""

import random

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_stages(spark, tmp_path):
    r = random.Random(4)
    say = lambda n: " ".join(r.choice(["moss", "lamp", "orchard", "quiet", "bridge", "ember", "fold"]) + str(r.randrange(30)) for _ in range(n))
    texts = [say(50) + (" scumlord fool" if i % 5 == 0 else "") for i in range(100)]
    rows = [(i, t, "en", f"s{i % 2}", len(t)) for i, t in enumerate(texts)] + [(200, texts[1], "en", "s0", 1), (201, texts[2] + " end", "en", "s0", 1), (202, say(40) + " mail a.b@c.de", "en", "s1", 1), (203, None, None, None, None)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i % 5 == 0)) for i in range(100)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    seen = []
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/out{i}")
        docs = spark.read.parquet(f"{tmp_path}/out{i}")
        seen.append(docs.toPandas())
    toxic, near, masked, mixed, ids = seen
    assert not set(toxic.doc_id) & {i for i in range(0, 100, 5)} and len(toxic) == 84
    assert set(toxic.doc_id) - set(near.doc_id) == {200, 201}
    assert masked.set_index("doc_id").text[202].endswith("<EMAIL>") and set(masked.doc_id) == set(near.doc_id)
    assert set(mixed.doc_id) <= set(masked.doc_id) and mixed.doc_id.value_counts().max() <= 3
    assert len(ids) == len(mixed) and (ids.n_tokens == ids.ids.map(len)).all()
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == len(ids)
