import numpy as np
import pytest
from pyspark.sql import functions as F

from equipart.llm import quality_classifier, queries, toxicity
from tests.conftest import SMALL

BIG = "/root/testdata/sf0.01"


def accuracy(spark, name, label):
    got = queries.QUERIES[name](spark, BIG).join(spark.read.parquet(f"{BIG}/labels.parquet"), "doc_id").where("held_out").collect()
    return np.mean([r["predicted"] == r[label] for r in got])


def test_quality_held_out(spark):
    assert accuracy(spark, "op3_quality_classifier", "quality") > 0.97


def test_toxicity_held_out(spark):
    assert accuracy(spark, "op6_toxicity", "toxic") > 0.9


@pytest.mark.parametrize("which", ["odd", "none"])
@pytest.mark.parametrize("operator,label", [(quality_classifier, "quality"), (toxicity, "toxic")])
def test_odd_rows(spark, which, operator, label, request):
    docs = request.getfixturevalue(which)
    labels = spark.createDataFrame([(4, 1, 1), (5, 0, 0), (4, 0, 0), (None, 1, 1), (99, None, None), (7, 1, 0), (8, 0, 1)], "doc_id long, quality int, toxic int")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    got = operator.classify(docs, labels, held, label).collect()
    assert len(got) == docs.count()
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)


def test_statistics_against_plain_python():
    import re

    texts = ["", "One TWO two two\nOne x\n\nOne x\n# 12", "é ü, é! $$"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.cumsum([0, *(len(t.encode()) for t in texts)])
    got = quality_classifier.statistics(raw, offsets)
    for t, row in zip(texts, got):
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        chars = max(1, sum(map(len, w)))
        assert np.isclose(row[0], np.log1p(len(w))) and np.isclose(row[1], np.log1p(chars / max(1, len(w)) if w else 0))
        assert np.isclose(row[4] ** 2, sum(c.isupper() and c.isascii() for c in t) / chars)
        assert np.isclose(row[8] ** 2, sum(a == b for a, b in zip(w, w[1:])) / max(1, len(w)))


@pytest.fixture(scope="module")
def model(spark):
    return toxicity.char_model(spark.createDataFrame([("you are a stupid idiot and a total loser moron said the pathetic clown",)] * 40, "text string"))


@pytest.mark.parametrize("seen,meant", [("1d10t", "idiot"), ("st00oooopid", None), ("s.t.u.p.i.d", "stupid"), ("m0r0n", "moron"), ("l0$er", "loser"), ("cl*wn", "clown"), ("looooser", "loser")])
def test_restoring(model, seen, meant):
    out = model.restore(seen)
    assert out == meant if meant else out.endswith("pid")


def test_spaced_letters_are_joined(model):
    known = {}
    raw = np.frombuffer(b"you s t u p i d thing", np.uint8)
    toxicity.restored_words(raw, np.array([0, len(raw)]), model, known)
    assert known == {"s t u p i d": "stupid"}


@pytest.mark.parametrize("text,words", [("you $tupid thing", "stupid"), ("an !diot here", "idiot"), ("(lown", "clown"), ("are a s t u p i d one", "a stupid"), ("$ t u p i d", "stupid"), ("the $ o s t u p i d", None), ("moro+ said", None)])
def test_signs_at_edges_and_words_among_spaced_letters(model, text, words):
    known = {}
    raw = np.frombuffer(text.encode(), np.uint8)
    feats, row, before = toxicity.restored_words(raw, np.array([0, len(raw)]), model, known)
    assert len(feats) == len(row) == len(before) and len(known) == 1
    if words:
        assert list(known.values()) == [words]
    hashes = set(feats[:, 0].tolist())
    for w in (words or "").split():
        data = np.frombuffer(w.encode(), np.uint8)
        assert int(toxicity.span_hash(data, np.array([0]), np.array([len(data)]))[0]) in hashes


def test_disguise_is_scored_like_the_word(spark):
    plain = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = [(i, f"the w{i}x {w} of y{i}z {v} thing") for i, (w, v) in enumerate([("idiot", "moron"), ("nice", "good")] * 30)]
    docs = spark.createDataFrame([*rows, (1000, "some 1d1ot and a m0ron"), (1001, "some nice and a good"), (1002, None), (1003, "the mor0n and an !diot"), (1004, "a i d i o t and m o r o n")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 2 == 0)) for i in range(60)], "doc_id long, toxic int")
    got = {r.doc_id: r.predicted for r in toxicity.classify(docs, labels, F.lit(False)).collect()}
    assert (got[1000], got[1001], got[1002], got[1003], got[1004]) == (1, 0, 0, 1, 1) and plain is not None
