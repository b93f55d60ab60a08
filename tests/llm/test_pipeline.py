from collections import defaultdict

import corpus_pipeline
from equipart.llm import quality_rules
from tests.conftest import SMALL
from tests.llm.conftest import words
from tests.llm.test_near_dedup import brute


def test_stages_take_effect(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALL)
        out.write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        if name != "best_fit_packing":
            assert out.columns == columns
            kept[name] = out.collect()
            docs = out
    first = spark.read.parquet(f"{SMALL}/documents.parquet")
    verdict = {r.doc_id for r in quality_rules.quality_rules(first).where("kept").collect()}
    assert {r.doc_id for r in kept["quality_rules"]} == verdict
    assert all(len(words(r.text)) >= 50 for r in kept["quality_rules"])
    texts = ["".join(words(r.text)) for r in kept["exact_dedup"]]
    assert len(set(texts)) == len(texts) and set(texts) == {"".join(words(r.text)) for r in kept["quality_rules"]}
    groups = brute(kept["exact_dedup"])
    assert {r.doc_id for r in kept["minhash_near_dedup"]} == {c for _, _, c in groups} and len(kept["minhash_near_dedup"]) == len({c for _, _, c in groups})
    times = defaultdict(int)
    for r in kept["source_mixing"]:
        times[r.doc_id] += 1
    assert max(times.values()) <= 2 and set(times) <= {r.doc_id for r in kept["minhash_near_dedup"]}
    total = sum(len(words(r.text)) for r in kept["source_mixing"])
    assert 1.3 < total / sum(len(words(r.text)) for r in kept["minhash_near_dedup"]) < 1.7
    pieces = out.groupBy("sequence_id").sum("length").collect()
    assert max(r[1] for r in pieces) <= 2048


def test_run_gives_the_packed_pieces(spark):
    assert corpus_pipeline.run(spark, SMALL).columns == ["doc_id", "piece", "start", "length", "ids_crc32", "offset", "sequence_id"]
