"""The pipeline's stages take effect, in order, on tables in a folder."""

import random

import corpus_pipeline
from tests.llm.test_operators import prose


def test_pipeline(spark, tmp_path):
    rng = random.Random(1)
    clean = [(i, prose(rng, rng.randint(60, 150))) for i in range(30)]
    item = prose(rng, 40)
    bad = [(100, "word " * 200), (101, clean[4][1] + " more"), (102, clean[5][1]), (103, clean[6][1].split(" ")[0] + " " + prose(rng, 50) + " " + item), (104, None)]
    private = [(105, prose(rng, 60) + " a.b@mail1.example.com " + prose(rng, 20))]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in clean + bad + private], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    at, seen = docs, []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, at, str(tmp_path)).write.parquet(f"{tmp_path}/out{k}")
        at = spark.read.parquet(f"{tmp_path}/out{k}")
        seen.append((name, {r.doc_id for r in at.select("doc_id").collect()}))
        if k < len(corpus_pipeline.STAGES) - 1:
            assert at.columns == docs.columns
        if name == "personal_data":
            assert "[EMAIL]" in at.where("doc_id = 105").first().text
    kept = {i for i, _ in clean} | {105}
    assert [s for _, s in seen] == [kept | {101, 102, 103}, kept | {103}, kept, kept, kept]
    assert corpus_pipeline.run(spark, str(tmp_path)).select("doc_id").distinct().count() == len(kept)


def test_few_texts_are_shuffled_to_find_the_first_of_each_class(spark, monkeypatch):
    from blockfill.llm import neardup

    rng = random.Random(3)
    texts = [prose(rng, 80) for _ in range(300)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in [*enumerate(texts), (400, texts[0]), (401, texts[1]), (0, texts[0]), (402, None)]], "doc_id long, text string, lang string, source string, n_chars long")
    parts, split = [], neardup.by_bitmap
    monkeypatch.setattr(neardup, "by_bitmap", lambda *a: parts.extend(split(*a)) or tuple(parts))
    got = neardup.first_of_each(docs, ("doc_id", "text", "lang", "source", "n_chars"))
    assert sorted(r.doc_id for r in got.collect()) == [*range(300), 402]
    assert parts[0].count() <= 10 and parts[0].count() + parts[1].count() == 303
