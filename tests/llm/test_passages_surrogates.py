import random
import re
import sys

import numpy as np
import pytest

from equipart.llm import passages, surrogates
from tests.llm.conftest import words


def test_compact_windows_cover_each_subsequence_once():
    rng = np.random.default_rng(2)
    for least in (1, 3, 5, 8):
        lengths = [0, 3, 30, 17, 1]
        h = rng.integers(0, 1 << 63, sum(lengths)).astype(np.uint64)
        h[10:14] = h[5]
        begins = np.cumsum([0, *lengths])
        c, left, right = passages.compact_windows(h, begins, least, np.uint32(77777))
        rank = ((h >> np.uint64(32)).astype(np.uint32) * np.uint32(77777)).astype(object)
        seen = set()
        for x, a, z in zip(c.tolist(), left.tolist(), right.tolist()):
            for i in range(a, x + 1):
                for j in range(x, z + 1):
                    if j - i + 1 >= least:
                        assert (i, j) not in seen and min(rank[i : j + 1]) == rank[x]
                        seen.add((i, j))
        want = sum(max(0, n - w + 1) for n in lengths for w in range(least, n + 1))
        assert len(seen) == want


@pytest.fixture(scope="module")
def shared(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    fill = lambda n: [word() for _ in range(n)]
    passage, short = fill(55), fill(40)
    rows = [fill(rng.randint(5, 90)) + passage + fill(rng.randint(5, 90)) for _ in range(30)]  # 0-29
    rows += [fill(20) + short + fill(20) for _ in range(6)]  # 30-35: too short
    near = fill(100)
    changed = list(near)
    changed[30], changed[70] = word(), word()
    rows += [fill(30) + near + fill(10), fill(7) + changed + fill(50)]  # 36, 37: near copies
    one = fill(60)
    rows += [one + fill(3) + one]  # 38: inside itself only
    rows += [["x"] * 5, fill(80), fill(80)]  # 39-41 clean
    texts = [" ".join(r) for r in rows] + [" ".join(rows[41]), None, "", " ".join(rows[41][:30])]
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


@pytest.mark.parametrize("hot", [4_000, 640])
def test_repeated_passages(shared, hot):
    got = {r.doc_id: r for r in passages.repeated_passages(shared.repartition(4), hot=hot).collect()}
    assert set(got) == {*range(30), 36, 37, 41, 42}
    assert all(got[i].class_id == 0 for i in range(30)) and got[37].class_id == 36 and got[42].class_id == 41
    texts = {r.doc_id: words(r.text) for r in shared.collect()}
    for i in range(30):
        spans = [tuple(map(int, x.split(":"))) for x in got[i].spans.split(",")]
        assert any(e - s >= 55 for s, e in spans) and got[i].dup_words <= len(texts[i])
    s, e = map(int, got[36].spans.split(":"))
    assert (s, e) == (30, 130)


def test_verbatim_passages_around_a_line_of_thousands(spark):
    rng = random.Random(31)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    fill = lambda n: [word() for _ in range(n)]
    line = fill(30)
    rows = [fill(30) + line + fill(30) for _ in range(3000)]
    for _ in range(150):
        a = rng.randint(0, 20)
        passage = fill(a) + line + fill(20 - a)
        rows += [fill(30) + passage + fill(30) for _ in range(2)]
    rng.shuffle(rows)
    at = {}
    for i, r in enumerate(rows):
        for j in range(len(r) - 49):
            at.setdefault(tuple(r[j : j + 50]), set()).add(i)
    pairs = {tuple(sorted(x)) for x in at.values() if len(x) == 2}
    assert len(pairs) == 150
    got = {r.doc_id: r for r in passages.repeated_passages(spark.createDataFrame([(i, " ".join(r)) for i, r in enumerate(rows)], "doc_id long, text string")).collect()}
    assert all(i in got and j in got and got[i].class_id == got[j].class_id == i and got[i].n_links == 1 for i, j in pairs)


def test_all_pairs_among_texts_of_common_pieces(spark):
    """Texts put together from pieces that are all common: every pair with 50 equal words ends in one class."""
    rng = random.Random(77)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    pieces = [[word() for _ in range(rng.randint(8, 45))] for _ in range(25)]
    rows = []
    for _ in range(500):
        rows.append([w for _ in range(rng.randint(1, 4)) for w in rng.choice(pieces) + [word() for _ in range(rng.choice([0, 0, 1, 30]))]])
    at, up = {}, list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    found = set()
    for i, r in enumerate(rows):
        for j in range(len(r) - 49):
            k = tuple(r[j : j + 50])
            if at.setdefault(k, i) != i:
                found |= {at[k], i}
                up[find(i)] = find(at[k])
    got = {r.doc_id: r.class_id for r in passages.repeated_passages(spark.createDataFrame([(i, " ".join(r)) for i, r in enumerate(rows)], "doc_id long, text string"), hot=200).collect()}
    assert len(found) > 30 and found <= set(got)
    assert all(got[i] == got[j] for i in found for j in found if find(i) == find(j))


@pytest.mark.parametrize("edit", ["change", "insert", "delete"])
def test_an_edit_beside_the_hits_loses_no_passage(edit):
    least = 46
    for seed in range(200):
        rng = np.random.default_rng(seed)
        n = int(rng.integers(57, 66))
        words_ = rng.integers(0, 1 << 40, n).tolist()
        at = int(rng.integers(5, n - 5))
        new = [int(rng.integers(0, 1 << 40))]
        other = {"change": words_[:at] + new + words_[at + 1 :], "insert": words_[:at] + new + words_[at:], "delete": words_[:at] + words_[at + 1 :]}[edit]
        text = lambda w: np.array([hash(tuple(w[i : i + 5])) & (1 << 62) - 1 for i in range(len(w) - 4)], np.uint64)
        fill = lambda: rng.integers(0, 1 << 40, 20).tolist()
        a, b = text([*fill(), *words_, *fill()]), text([*fill(), *other, *fill()])
        for hit in (20, 20 + n - 5):  # one hit, on either side of the edit
            y = hit + (len(other) - n if hit > 20 + at else 0)
            got = passages.common_runs(a, b, [(hit, y)], least)
            assert got == [(20, 20 + n - 4, 20, 20 + len(other) - 4)], (seed, hit, at, n)


def test_verbatim_pairs_of_the_tables_are_found(documents):
    rows = documents.select("doc_id", "text").collect()
    at, again = {}, set()
    for r in rows:
        w = words((r.text or "").lower())
        for i in range(len(w) - 59):
            k = tuple(w[i : i + 60])
            if at.setdefault(k, r.doc_id) != r.doc_id:
                again |= {at[k], r.doc_id}
    got = {r.doc_id for r in passages.repeated_passages(documents).collect()}
    assert again <= got


@pytest.mark.parametrize("which", ["odd", "none"])
def test_passages_of_odd_rows(which, request):
    docs = request.getfixturevalue(which)
    got = sorted(r.doc_id for r in passages.repeated_passages(docs).collect())
    assert got == ([7, 8] if which == "odd" else [])


CASES = ["a.bc9@mail7.example.com", "4556737586899855", "99.231.176.198", "+1 (223) 555-5938", "123-45-6789", "DE89 3704 0044 0532 0130 00", "Mrs. Anna Иванова", "Herr Müller"]


@pytest.mark.parametrize("value", CASES)
def test_format_and_coreference(value):
    (a, e, kind), *rest = surrogates.detect(f"x {value} y")
    assert (a, e) == (2, 2 + len(value)) and not rest
    new = surrogates.surrogate(kind, value, "k")
    assert new != value and new == surrogates.surrogate(kind, value, "k") != surrogates.surrogate(kind, value, "other")
    shape = lambda s: re.sub(r"[^\W\d_]", "a", re.sub(r"\d", "0", s))
    if kind == "card":
        d = "".join(c for c in new if c.isdigit())
        assert surrogates.luhn(d[:-1]) == int(d[-1])
    if kind == "ip":
        assert all(int(x) < 256 for x in new.split("."))
    elif kind != "name":
        assert shape(new) == shape(value)
    if value.startswith("Mrs"):
        assert new.split()[1] in surrogates.FEMALE_NAMES and all("а" <= c.lower() <= "я" for c in new.split()[2])


def test_permutation_is_a_bijection():
    for size, make in ((1000, lambda i: f"{i:03}"), (441, lambda i: "bcdfghjklmnpqrstvwxyz"[i % 21] + "-" + "bcdfghjklmnpqrstvwxyz"[i // 21].upper())):
        assert len({surrogates.permute(make(i), "k", "t") for i in range(size)}) == size
    assert len({surrogates.surrogate("ip", f"10.0.{i // 256}.{i % 256}", "k") for i in range(2000)}) == 2000


def test_replaced_documents(spark, documents):
    out = surrogates.replace_entities(documents).collect()
    old = {r.doc_id: r.text for r in documents.collect()}
    assert len(out) == len(old)
    for r in out:
        assert (r.text == old[r.doc_id]) == (r.n_entities == 0)
        for m in re.findall(r"[a-z]+\.\d\d@mail\d\.example\.com", old[r.doc_id]):
            assert m not in r.text


def test_clashes_are_redrawn(spark):
    d = spark.createDataFrame([(i, f"call {i:03}-45-6789 and {a}-45-6789") for i in range(300) for a in ("100",)], "doc_id long, text string")
    texts = [r.text for r in surrogates.replace_entities(d).collect()]
    assert len(set(texts)) == 300


@pytest.mark.parametrize("which", ["odd", "none"])
def test_surrogates_of_odd_rows(which, request):
    docs = request.getfixturevalue(which)
    out = surrogates.replace_entities(docs)
    assert out.columns[: len(docs.columns)] == docs.columns and out.count() == docs.count()
    assert sorted(map(str, (r.text for r in out.collect()))) == sorted(map(str, (r.text for r in docs.collect())))


def test_every_initial_changes_and_stays_distinct(spark):
    letters = [chr(c) for c in range(65, 91)]
    docs = spark.createDataFrame([(i, f"said Mr {c} today") for i, c in enumerate(letters)], "doc_id long, text string")
    new = {r.doc_id: r.text for r in surrogates.replace_entities(docs).collect()}
    assert len(set(new.values())) == 26 and all(new[i] != f"said Mr {c} today" for i, c in enumerate(letters))


def test_people_keep_gender_and_coreference(spark):
    texts = [
        "Mr John Smith wrote. John Smith, or Smith, has john.smith@firm.example.com now.", "Later Mr. Smith met Mrs Priya Patel; Priya Patel left.", "Susan Patel came.",
        "Mr 李明 was there.", None, "",
    ]
    docs = spark.createDataFrame([(i, t, "mine") for i, t in enumerate(texts)], "doc_id long, text string, kinds string")
    out = surrogates.replace_entities(docs)
    assert out.columns == ["doc_id", "text", "kinds", "n_entities", "kinds_", "spans"]
    got = {r.doc_id: r for r in out.collect()}
    assert all(r.kinds == "mine" for r in got.values()) and got[4].text is None and got[5].text == ""
    m = re.fullmatch(r"Mr (\w+) (\w+) wrote. (\w+) (\w+), or (\w+), has (\w+)\.(\w+)@(\w+\.\w+)\.com now.", got[0].text)
    given, smith = m[1], m[2]
    assert given in surrogates.MALE_NAMES and given != "John" and smith != "Smith"
    assert (m[3], m[4], m[5], m[6], m[7]) == (given, smith, smith, given.lower(), smith.lower())
    m = re.fullmatch(r"Later Mr\. (\w+) met Mrs (\w+) (\w+); (\w+) (\w+) left\.", got[1].text)
    assert m[1] == smith and m[2] == m[4] != "Priya" and m[2].endswith("a") and m[3] == m[5] != "Patel"
    assert got[2].text.split()[0] in surrogates.FEMALE_NAMES and got[2].text.split()[1] == m[3]
    one = re.fullmatch(r"Mr (\w+) was there\.", got[3].text)[1]
    assert one != "李明" and all("\u4e00" <= c <= "\u9fff" for c in one)


def test_against_the_operator_row_by_row(documents):
    """The query's rows are the plain replacement of each text's spans, one after another."""
    turns = surrogates.redrawn(documents, "k")
    old = {r.doc_id: r.text for r in documents.collect()}
    for r in surrogates.replace_entities(documents, "k").collect():
        text = old[r.doc_id]
        names = [text[int(a) : int(e)] for k, a, e in (x.split(":") for x in r.spans.split(",") if x) if k == "name"]
        for k, a, e in reversed([x.split(":") for x in r.spans.split(",") if x]):
            v = text[int(a) : int(e)]
            new = surrogates.surrogate(k, v, "k", turns.get((k, surrogates.canonical(k, v)), 0), turns, surrogates.genders_in(names))
            assert new != v
            text = text[: int(a)] + new + text[int(e) :]
        assert text == r.text


def linked(parts):
    """Links of `_link` for batches of rows (route, sub, ref, at), as a set of unordered pairs of (ref, at)."""
    import pyarrow as pa

    names = ["key", "sub", "ref", "at"]
    batches = [pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*p)], names=names) for p in parts]
    out = [r for b in passages._link(iter(batches)) for r in b.to_pylist()]
    return {frozenset([(r["a"], r["at_a"] >> 4), (r["b"], r["at_b"] >> 4)]) for r in out}


def test_links_whatever_the_order_inside_a_group(monkeypatch):
    rng = random.Random(4)
    at = lambda place, f=1: (place << 32) | f
    rows = [(route, rng.randrange(3), ref, at(rng.randrange(50))) for route in range(40) for ref in rng.sample(range(100), rng.choice([1, 1, 2, 5, 9]))]
    want = set()
    for route in range(40):
        group = sorted((r, p, s) for k, s, r, p in rows if k == route)
        for r, p, s in group:
            heads = [group[0], next(g for g in group if g[2] == s)]
            want |= {frozenset([(r, p >> 4), (h[0], h[1] >> 4)]) for h in heads if h[:2] != (r, p) and (h is heads[0] or h[0] != r)}
    rng.shuffle(rows)
    rows.sort(key=lambda r: r[0])
    for size in (1, 7, len(rows)):
        assert linked([rows[i : i + size] for i in range(0, len(rows), size)]) == want
    # a head sent along comes first, though its text is not the least; it stays the head of each later run
    sent = [(5, 9, 70, ~at(3))] + [(5, 100 + i, i, at(1)) for i in range(60)]
    star = {frozenset([(70, at(3) >> 4), (i, at(1) >> 4)]) for i in range(60)}
    assert linked([sent]) == star
    monkeypatch.setattr(passages, "GROUP_ROWS", 10)
    assert linked([sent[i : i + 4] for i in range(0, len(sent), 4)]) == star


@pytest.mark.parametrize("f", [0, 1])
@pytest.mark.parametrize("told", [False, True])
def test_runs_of_a_large_group_lose_no_link(monkeypatch, f, told):
    """Windows of one `sub` stay linked with each other, and with the group's head, when its rows come in several runs."""
    rng = random.Random(9)
    at = lambda place: (place << 32) | f
    refs = iter(rng.sample(range(1000), 200))
    rows = [(5, s, next(refs), at(rng.randrange(90))) for s, n in enumerate((7, 40, 1, 25, 40)) for _ in range(n)]
    first = [(5, 3, 2000, ~at(1))] if told else [(5, 0, -1, at(1))]
    monkeypatch.setattr(passages, "GROUP_ROWS", 10)
    for size in (1, 4, 15):
        both = first + rows + [(6, 0, 1, at(2)), (6, 0, 2, at(2))]
        got = {frozenset(ref for ref, _ in pair) for pair in linked([both[i : i + size] for i in range(0, len(both), size)])}
        assert frozenset([1, 2]) in got
        head = first[0][2]
        for s in range(5):
            mine = {r[2] for r in rows if r[1] == s} | ({head} if first[0][1] == s else set())
            start = min(mine, key=lambda r: (r != head, -sum(r in pair for pair in got)))
            # one of them is linked with all others
            assert all(frozenset([start, r]) in got for r in mine - {start})
            assert start == head or frozenset([start, head]) in got
            if f:
                assert all(frozenset([head, r]) in got for r in mine - {head})


def plain_runs(a, b, hits, least):
    """Passages around hits by comparing each run with every open passage, one step at a time."""
    known, where = np.unique(b, return_index=True)
    first = dict(zip(known.tolist(), where.tolist()))
    told = {x - y for x, y in hits}
    cells = {(i - j, i) for i in range(len(a)) for j in range(len(b)) if a[i] == b[j] and (i - j in told or (first[int(a[i])] == j and min(abs(i - j - d) for d in told) <= least // 4))}
    runs = []
    for d, i in sorted(cells):
        if runs and runs[-1][2] == d and runs[-1][1] == i:
            runs[-1][1] += 1
        else:
            runs.append([i, i + 1, d])
    runs.sort(key=lambda r: (r[0], r[2]))
    parts, reach = [], None
    for r in runs:
        if reach is None or r[0] > reach + least:
            parts.append([])
        parts[-1].append(r)
        reach = max(reach or 0, r[1])
    out = []
    for x, z, d in (r for part in parts if sum(z - x for x, z, _ in part) >= 0.75 * least for r in part):
        for last in reversed(out):
            sa, ea, sb, eb, same = last
            if x - least <= ea < z and z - d > eb and x - d >= eb - max(0, ea - x):
                grown = same + z - max(x, ea)
                if grown >= 0.75 * (z - sa + z - d - sb - grown):
                    last[1], last[3], last[4] = z, z - d, grown
                    break
        else:
            out.append([x, z, x - d, z - d, z - x])
    sets = [(r[:4], set(a[r[0] : r[1]].tolist()), set(b[r[2] : r[3]].tolist())) for r in out if min(r[1] - r[0], r[3] - r[2]) >= least]
    return [tuple(r) for r, x, y in sets if len(x & y) >= 0.75 * len(x | y)]


@pytest.mark.parametrize("least", [8, 20])
def test_runs_against_plain_steps_on_texts_that_repeat_themselves(least):
    some = 0
    for seed in range(150):
        rng = np.random.default_rng(seed)
        pieces = [rng.integers(0, 1 << 62, int(rng.integers(2, 2 * least))) for _ in range(5)]
        cut = lambda x: x if rng.random() < 0.5 else np.delete(x, int(rng.integers(len(x))))
        text = lambda: np.concatenate([np.concatenate([cut(pieces[rng.integers(5)]), rng.integers(0, 1 << 62, int(rng.integers(0, 4)))]) for _ in range(6)]).astype(np.uint64)
        a, b = text(), text()
        place = {x: j for j, x in enumerate(b.tolist())}
        hits = [(i, place[x]) for i, x in enumerate(a.tolist()) if x in place and rng.random() < 0.3]
        if hits:
            got = passages.common_runs(a, b, hits, least)
            assert got == plain_runs(a, b, hits, least), seed
            some += len(got)
    assert some > 100


def test_runs_of_a_repeated_piece_meet_few_open_passages():
    """A run is compared with the passages that end near it in b, not with all that are open."""
    rng = np.random.default_rng(5)
    piece = rng.integers(0, 1 << 62, 50)
    text = lambda: np.concatenate([x for _ in range(30) for x in (piece, rng.integers(0, 1 << 62, 30))]).astype(np.uint64)
    a, b = text(), text()
    hits = [(80 * i, 80 * j) for i in range(30) for j in range(30)]
    steps = [0]

    def count(frame, event, _):
        if frame.f_code is passages.common_runs.__code__:
            steps[0] += event == "line"
            return count
        return None

    before = sys.gettrace()
    sys.settrace(count)
    try:
        got = passages.common_runs(a, b, hits, 46)
    finally:
        sys.settrace(before)
    # with every open passage looked at, it is 226,811 steps
    assert len(got) == 900 and steps[0] < 40_000


def test_content_around_centres_ends_with_the_text():
    import pyarrow as pa

    rng = random.Random(6)
    texts = [" ".join(rng.choice("abcdefghijklmnop") for _ in range(n)) for n in (60, 0, 3, 50, 51, 200)]
    table = pa.RecordBatch.from_pydict({"ref": list(range(len(texts))), "text": texts})
    least, seen = 46, 0
    odd = passages.mix(np.arange(1, 2 * least, dtype=np.uint64)) | np.uint64(1)
    for out in passages._windows(least, 2)(iter([table])):
        for sub, ref, at in zip(*(out.column(i).to_pylist() for i in (1, 2, 3))):
            if at & 15 == 0:
                raw, offsets = passages.text_buffers(pa.array([texts[ref]]))
                h = passages.sequence(raw, offsets)[0]
                c = at >> 32
                total = sum(int(h[c + j]) * int(odd[j + least - 1]) for j in range(1 - least, least) if 0 <= c + j < len(h))
                assert passages.mix(np.array([total & (1 << 64) - 1], np.uint64)).view(np.int64)[0] == sub
                seen += 1
    assert seen > 5


def test_words_are_counted_as_by_the_pattern():
    import pyarrow as pa

    texts = ["", " ", "a", " a\tb\x0bc\n", "x\u00a0y z", "\x1c \x85", "é" * 300_000, "w " * 300_000, None]
    got = passages._word_counts(iter([pa.RecordBatch.from_pydict({"ref": list(range(len(texts))), "text": texts})]))
    assert [tuple(r.values()) for b in got for r in b.to_pylist()] == [(i, len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))) for i, t in enumerate(texts)]


def test_verification_forgets_texts_without_loss(shared, monkeypatch):
    docs = shared.select(shared.doc_id.alias("ref"), "text").where("text is not null").toPandas()
    texts = dict(zip(docs["ref"].tolist(), docs["text"]))
    import pyarrow as pa

    pairs = [(a, z) for z in range(1, 12) for a in range(z)] + [(36, 37)]
    place = lambda t, s: words(texts[t]).index(s)
    common = next(w for w in words(texts[0]) if all(w in words(texts[i]) for i in range(12)))
    near = next(w for w in words(texts[36]) if w in words(texts[37]))
    x = [[(place(a, near if a == 36 else common) << 32) | passages.EXACT] for a, _ in pairs]
    y = [[(place(z, near if a == 36 else common) << 32) | passages.EXACT] for a, z in pairs]
    table = pa.table({"a": [a for a, _ in pairs], "b": [z for _, z in pairs], "hits_a": x, "hits_b": y, "text_a": [texts[a] for a, _ in pairs], "text_b": [texts[z] for _, z in pairs]})
    run = lambda: sorted(tuple(r.values()) for b in passages._verify(46, 2)(iter(table.to_batches(max_chunksize=5))) for r in b.to_pylist())
    all_held = run()
    assert {r[:2] for r in all_held} == set(pairs)
    monkeypatch.setattr(passages, "HELD", 0)
    assert run() == all_held
