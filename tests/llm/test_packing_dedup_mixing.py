import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest

from equipart.llm import exact_dedup, mixing, packing
from equipart.llm.queries import tokenizer_file
from tests.llm.conftest import SPACE, words


def brute_pieces(rows):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_file())
    for r in rows:
        ids = [*t.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        for p in range(-(-len(ids) // 2048)):
            cut = ids[p * 2048 : p * 2048 + 2048]
            yield r["doc_id"], p, p * 2048, len(cut), zlib.crc32(np.array(cut, "<u4").tobytes())


@pytest.mark.parametrize("which", ["odd", "documents", "none"])
def test_packing(which, request):
    docs = request.getfixturevalue(which)
    out = packing.pack_pieces(docs.repartition(5), tokenizer_file(), fan_in=2).collect()
    key = lambda x: tuple((v is None, v) for v in x)
    assert sorted([(r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in out], key=key) == sorted(brute_pieces(docs.collect()), key=key)
    bins = defaultdict(list)
    for r in out:
        bins[r.sequence_id].append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
    if which == "documents":
        assert len(bins) <= 1.02 * -(-sum(r.length for r in out) // 2048) + 1


def test_sequences_hold_their_ids(documents):
    out = packing.packed_sequences(documents.limit(40), tokenizer_file()).collect()
    assert all(len(r.ids) == r.length <= 2048 for r in out)


def test_rice_round_trip():
    v = np.unique(np.random.default_rng(1).integers(0, 1 << 62, 5000).astype(np.uint64))
    bits = exact_dedup.rice_bits(len(v), 1 << 62)
    assert (exact_dedup.rice_decode(exact_dedup.rice_encode(v, bits), len(v), bits) == v).all()


@pytest.mark.parametrize("which", ["odd", "documents", "none"])
def test_exact(which, request):
    docs = request.getfixturevalue(which)
    rows = docs.collect()
    groups = defaultdict(list)
    for r in rows:
        groups[re.sub(SPACE, "", r["text"] or "")].append(r)
    want = []
    for norm, g in groups.items():
        best = min(g, key=lambda r: (-len(r["text"] or ""), r["doc_id"] is None, r["doc_id"] or 0))
        want += [(r["doc_id"], best["doc_id"], len(g), hashlib.sha256(norm.encode()).hexdigest()) for r in g]
    got = exact_dedup.exact_duplicates(docs.repartition(3)).collect()
    assert sorted(map(str, want)) == sorted(str((r.doc_id, r.keep_id, r.group_size, r.text_sha256)) for r in got)
    assert sum(r.kept for r in got) == len(groups)
    stay = exact_dedup.drop_exact_duplicates(docs)
    assert stay.columns == docs.columns
    best = [min(g, key=lambda r: (-len(r["text"] or ""), r["doc_id"] is None, r["doc_id"] or 0)) for g in groups.values()]
    assert sorted(str((r["doc_id"], r["text"])) for r in stay.collect()) == sorted(str((r["doc_id"], r["text"])) for r in best)


def brute_targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    total, target, full = 1.5 * sum(sizes.values()), {}, set()
    while True:
        left, w = total - sum(2 * sizes[s] for s in full), sum(weight[s] for s in order if s not in full)
        over = [s for s in order if s not in full and left * weight[s] / w > 2 * sizes[s]]
        if not over:
            return {s: 2 * sizes[s] if s in full else left * weight[s] / w for s in order}
        full |= set(over)


@pytest.mark.parametrize("which", ["odd", "documents", "none"])
def test_mixing(which, request):
    docs = request.getfixturevalue(which)
    sizes, n = defaultdict(int), 0
    for r in docs.collect():
        sizes[r["source"]] += len(words(r["text"]))
        n += 1
    got = mixing.mix_sources(docs.repartition(3), bucket_rows=50).collect()
    assert len(got) == n
    target, taken = brute_targets(sizes) if sizes else {}, defaultdict(int)
    for r in got:
        assert r.source_size == sizes[r.source] and abs(r.target - target[r.source]) < 1e-6 * (1 + r.target)
        assert 0 <= r.taken <= 2 * r["size"]
        taken[r.source] += r.taken
    for s in sizes:
        assert abs(taken[s] - target[s]) <= 3 * mixing.BLOCK_WORDS
        assert sum(x.words for x in r.shards) == r.taken
    for quotas in mixing.apportion(mixing.source_targets(docs.sparkSession.createDataFrame(list(sizes.items()), "source string, source_size long")), mixing.BLOCK_WORDS, mixing.SHARDS).collect() if sizes else ():
        per = defaultdict(int)
        for r in got:
            for x in r.shards if r.source == quotas.source else ():
                per[x.shard] += x.words
        if sum(quotas.quotas) == quotas.seats:  # full shards; only the line's last block is short
            assert all(abs(per[t] - q * mixing.BLOCK_WORDS) < 2 * mixing.BLOCK_WORDS for t, q in enumerate(quotas.quotas))
    again = mixing.mix_sources(docs.repartition(2), bucket_rows=50).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))


def test_apportionment_is_the_divisor_method(spark):
    rng = np.random.default_rng(3)
    t = [(f"s{i:02}", 10_000, int(i), 1.0, float(x)) for i, x in enumerate(rng.pareto(1, 30) * 1000 + 1)]
    total = sum(r[4] for r in t)
    block = total / 500
    got = {r.source: r for r in mixing.apportion(spark.createDataFrame(t, "source string, source_size long, place int, weight double, target double"), block, 4).collect()}
    seats = defaultdict(int)
    for n in range(1, 501):
        s = max(t, key=lambda r: (r[4] / (2 * seats[r[0]] + 1), -r[2]))[0]
        seats[s] += 1
        if n % 125 == 0:
            assert {k: sum(v.quotas[: n // 125]) for k, v in got.items()} == {r[0]: seats[r[0]] for r in t}


def test_words_that_break_polynomial_hashes(spark):
    """Complementary Thue-Morse words agree under any polynomial modulo a power of two."""
    word = lambda n, a, b: "".join(a if bin(i).count("1") % 2 else b for i in range(n))
    texts = [f"{word(n, *ab)} common end" for n in (512, 1024, 2048, 4096) for ab in ("ab", "ba")]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = packing.pack_pieces(docs.coalesce(1), tokenizer_file()).collect()
    assert sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == sorted(brute_pieces(docs.collect()))


def test_counted_best_fit_is_best_fit():
    rng = np.random.default_rng(4)
    for trial in range(60):
        capacity = int(rng.integers(5, 60))
        lengths = rng.integers(1, capacity + 1, int(rng.integers(1, 200)))
        group = rng.integers(0, 3, len(lengths))
        items = [(int(n), int(g), int(((lengths == n) & (group == g)).sum())) for n in np.unique(lengths) for g in range(3) if ((lengths == n) & (group == g)).any()]
        placed, bins = packing.fit_counts(items, capacity)
        want, _ = packing.best_fit(lengths, capacity)
        assert sum(b[1] for b in bins) == want.max() + 1
        cells = defaultdict(list)
        seen = defaultdict(int)
        for g, n, first, count, start, each, at in placed:
            assert first == seen[g, n]
            seen[g, n] += count
            for t in range(count):
                cells[start + t // each].append((at + t % each * n, n))
        assert dict(seen) == {(g, n): c for n, g, c in items}
        fill = {first + i: f for first, k, f in bins for i in range(k)}
        for b, parts in cells.items():
            at = 0
            for offset, n in sorted(parts):
                assert offset == at
                at += n
            assert at == fill[b] <= capacity


def test_many_equal_bins_all_merge(spark):
    docs = spark.createDataFrame([(i, "word " * 681) for i in range(300)], "doc_id long, text string").repartition(12)
    got = packing.pack_pieces(docs, tokenizer_file(), fan_in=2).collect()
    assert len({r.sequence_id for r in got}) == -(-300 // (2048 // max(r.length for r in got)))


def test_repeated_rows_keep_their_share_of_the_mix(spark):
    rows = [(1, "a b c d", "s", i) for i in range(6)] + [(i, "w " * 4, "s", 0) for i in range(2, 200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, extra long")
    got = mixing.mixed_documents(docs)
    assert got.columns == docs.columns and 1.4 * len(rows) <= got.count() <= 1.6 * len(rows)
    copies = [r.extra for r in got.where("doc_id = 1").collect()]
    assert 6 <= len(copies) <= 12 and max(copies.count(i) for i in range(6)) - min(copies.count(i) for i in range(6)) <= 1


def test_of_equal_rows_one_stays_whole(spark):
    rows = [(1, "x y", "p"), (1, "x y", "q"), (1, "xy", "r"), (2, "x  y z", None), (2, "x  y z", "t")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = exact_dedup.drop_exact_duplicates(docs).collect()
    assert sorted((r.doc_id, r.text) for r in got) == [(1, "x y"), (2, "x  y z")] and all(tuple(r) in rows for r in got)


def test_mixing_leaves_texts_where_they_are(spark):
    """Numbers of copies go to the texts, not texts to the numbers, however large Spark takes the tables for."""
    docs = spark.createDataFrame([(i, f"w{i} a b c", "s") for i in range(30)], "doc_id long, text string, source string")
    name = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(name)
    spark.conf.set(name, "-1")
    try:
        got = mixing.mixed_documents(docs)
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
        few = got.count()
    finally:
        spark.conf.set(name, before)
    assert few == mixing.mixed_documents(docs).count()
