import random
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest

from equipart.llm import components, near_dedup
from tests.llm.conftest import words


def brute(rows):
    """component_id by row index."""
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets, at = [], defaultdict(list)
    for i, r in enumerate(rows):
        w = words((r["text"] or "").translate(lower))
        s = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
        sets.append(s)
        for g in s:
            at[g].append(i)
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, s in enumerate(sets):
        shared = defaultdict(int)
        for g in s:
            for j in at[g]:
                if j < i:
                    shared[j] += 1
        for j, n in shared.items():
            if 100 * n >= 75 * (len(s) + len(sets[j]) - n):
                up[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        k, d = find(i), r["doc_id"]
        if d is not None and (k not in least or d < least[k]):
            least[k] = d
    return [(r["doc_id"], len(s), least.get(find(i))) for i, (r, s) in enumerate(zip(rows, sets))]


@pytest.fixture(scope="module")
def crowd(spark):
    """A crowd of near copies of one text, one of exact copies, a shared passage, and borderline pairs."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    base, common, rows = [word() for _ in range(200)], [word() for _ in range(60)], []
    for i in range(150):
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(200)] = word()
        rows.append(" ".join(w))
    rows += [" ".join(base).upper()] * 40
    rows += [" ".join(common + [word() for _ in range(rng.randint(5, 60))]) for _ in range(80)]
    for n in range(4, 14):
        w = [word() for _ in range(100)]
        v = list(w)
        for j in range(n):
            v[8 * j] = word()
        rows += [" ".join(w), " ".join(v)]
    rng.shuffle(rows)
    return spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")


@pytest.mark.parametrize("which,hot", [("odd", 50_000), ("documents", 50_000), ("none", 50_000), ("crowd", 50_000), ("crowd", 64)])
def test_near_duplicates(which, hot, request):
    docs = request.getfixturevalue(which)
    got = near_dedup.near_duplicates(docs.repartition(3), hot=hot).collect()
    assert sorted(map(str, brute(docs.collect()))) == sorted(str((r.doc_id, r.n_shingles, r.component_id)) for r in got)
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


@pytest.mark.parametrize("one_task", [0, 1000])
def test_components_of_a_path_and_a_star(spark, one_task):
    links = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 150)] + [(7, 7)]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(links, "u long, v long"), one_task=one_task).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{i: 100 for i in range(100, 150)}}


def test_dropping_with_null_and_repeated_ids(spark):
    text = lambda seed, n=60: " ".join(f"w{seed}x{i}" for i in range(n))
    rows = [(1, text(1)), (None, text(1) + " end"), (None, text(2)), (None, text(3)), (5, text(4)), (6, text(5)), (6, text(4) + " end"), (7, text(5) + " end"), (8, ""), (None, "")]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, source string")
    got = near_dedup.drop_near_duplicates(docs)
    assert got.columns == docs.columns
    kept = [(1, text(1)), (None, text(2)), (None, text(3)), (5, text(4)), (6, text(5)), (8, ""), (None, "")]
    assert sorted(map(str, kept)) == sorted(str((r.doc_id, r.text)) for r in got.collect())


@pytest.mark.parametrize("size", [900, 30_000])
def test_a_large_region_is_compared_whole(size):
    n, rng = 9_000, np.random.default_rng(8)
    marks = rng.integers(0, 1 << 63, (n, 5)).astype(np.uint64)
    marks[:, 4] &= np.uint64(0xFFFFFFFF)  # 144 places of 2 bits
    keys = [f"{i:016}".encode() for i in range(n)]
    pairs = {(100, 8_900), (4_000, 4_300), (0, 8_999), (2_000, 6_500)}
    for i, j in pairs:
        marks[j] = marks[i]
    table = pa.table({"route": [7] * n + [8], "tree": pa.array([3] * n + [0], pa.int32()), "k": [*keys, b"z" * 16], "sketch": [m.tobytes() for m in marks] + [b"z" * 40]})
    found = [r for b in near_dedup._regions(iter(table.to_batches(size))) for r in b.to_pylist() if r["a"]]
    assert {(int(r["a"]), int(r["b"])) for r in found} == pairs


def test_pairs_in_different_parts_of_a_crowded_prefix_meet(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    common, rows = [word() for _ in range(150)], []
    for _ in range(400):
        own = [word() for _ in range(45)]
        rows += [" ".join([*common, *own]), " ".join([*common, *own[:-17], *[word() for _ in range(17)]])]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    classes = docs.mapInArrow(near_dedup._describe, "doc_id long, n_shingles long, k binary, sig binary").select("k", "sig").cache()
    pairs = [{(r.a, r.b) for r in near_dedup.candidate_regions(classes, hot).where("a is not null and a <> b").collect()} for hot in (50_000, 128)]
    dense = [{(r.members) for r in near_dedup.candidate_regions(classes, hot).where("members is not null").collect()} for hot in (50_000, 128)]
    keys = {r.doc_id: r.k for r in docs.mapInArrow(near_dedup._describe, "doc_id long, n_shingles long, k binary, sig binary").collect()}
    for found, crowds in zip(pairs, dense):
        together = [{m[i : i + 16] for i in range(0, len(m), 16)} for m in map(bytes, crowds)]
        for i in range(0, 800, 2):
            a, b = sorted((bytes(keys[i]), bytes(keys[i + 1])))
            assert (a, b) in found or any(a in t and b in t for t in together)


def test_neighbours_have_the_longest_common_prefixes():
    rng = np.random.default_rng(12)
    marks = rng.integers(0, 1 << 63, (300, 5)).astype(np.uint64)
    marks[:, 4] &= np.uint64(0xFFFFFFFF)
    marks[200:] = marks[rng.integers(0, 200, 100)]
    marks[200:, 2] ^= np.uint64(1) << rng.integers(0, 60, 100).astype(np.uint64)  # one place of byte 16 to 23 differs
    label = lambda m, t: np.roll(m.view(np.uint8)[:36], -t).tolist()
    common = lambda a, b: next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), 36)
    for tree in (0, 17, 35):
        order = near_dedup.prefix_order(marks, tree)
        labels = [label(marks[i], tree) for i in order]
        assert labels == sorted(labels)
        for at in range(1, 299, 13):
            deepest = max(common(labels[at], x) for i, x in enumerate(labels) if i != at)
            assert deepest == max(common(labels[at], labels[at - 1]), common(labels[at], labels[at + 1]))


def test_two_words_are_never_one(spark):
    """Complementary Thue-Morse words, which polynomial hashes confuse, link nothing."""
    word = lambda a, b: "".join(a if bin(i).count("1") % 2 else b for i in range(4096))
    docs = spark.createDataFrame([(i, f"{word(*ab)} " * 9) for i, ab in enumerate(("ab", "ba", "cd", "dc"))], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in near_dedup.near_duplicates(docs).collect()}
    assert got == {i: i for i in range(4)}
