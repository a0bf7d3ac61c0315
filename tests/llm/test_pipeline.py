import re

import corpus_pipeline
from pairwalk.llm.common import written


def test_stages_in_turn(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "near_duplicates", "secrets", "mixing", "byte_bpe"]
    sizes, columns = {}, docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = written(stage(spark, docs, sf), name)
        sizes[name] = docs.count()
        if name != "byte_bpe":
            assert docs.columns == columns
        if name == "toxicity":
            insults = re.compile(r"\b(trash|pathetic|idiot|disgusting|worthless|stupid|clown|scum|loser|moron)\b", re.I)
            gone = before.join(docs, "doc_id", "left_anti").collect()
            assert gone and sum(bool(insults.search(r.text)) for r in gone) >= 0.5 * len(gone)
        if name == "near_duplicates":
            assert docs.select("text").distinct().count() == docs.count()
        if name == "secrets":
            assert docs.count() == before.count() and docs.filter("text rlike 'token = \"[0-9a-f]{24}'").isEmpty()
        if name == "mixing":
            words = lambda d: sum(len(r.text.split()) for r in d.select("text").collect())
            assert abs(words(docs) - 1.5 * words(before)) < 0.02 * words(before)
    again = corpus_pipeline.run(spark, sf)
    assert again.count() == sizes["byte_bpe"] and again.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert again.exceptAll(docs).isEmpty()
