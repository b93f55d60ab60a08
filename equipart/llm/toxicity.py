"""Toxicity by noisy-channel deobfuscation.

A character language model (interpolated trigrams over UTF-8 bytes) is counted over the whole corpus.  Words
that look disguised become lattices: a look-alike sign may stand for letters or for itself, a run of a letter
for one or two, a sign at an edge also for nothing, a separator for nothing, a space between single letters for nothing or for
the end of a word; Viterbi decoding finds the reading that the model likes
best.  The restored words are then scored: a lexicon of words and word beginnings with their shrunk posterior
of toxicity, learned from the labelled training rows; the log-odds of a text's distinct words add up.

Defined cases: a null or empty text scores the base (no evidence); so does every text without toxic training rows; null
labels and labels without a document are left aside; a doc_id with two labels counts twice; a null doc_id is
held out; repeated rows are rows; words and texts of any length are read whole; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import InitVar, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textcore import LOWER, blocks, span_hash, text_buffers, word_spans

#: Labelled training rows at most, lowest hash of doc_id first (broadcast: 12 bytes each).
LABELLED = 2_000_000
#: A lexicon entry needs this posterior (PRIOR rows of the base rate are mixed in), so many toxic rows and this
#: share of them, at most this share of clean rows among its own, and in so many words' company a toxic row.
CONTEXTS = 0.3
SURE, PRIOR, LEAST_TOXIC, LEAST_SHARE, IMPURE = 0.6, 2.0, 3, 0.01, 0.03
PREFIXES = (4, 5)
#: Log-odds that the words of a text must outweigh together.
DOUBT = 2.5
# Signs that look like letters.
LOOK = {"0": "o", "1": "il", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "*": "aeiou"}
SEPARATORS = "._-~*/"
#: Cost in nats of a new word among spaced letters.
BETWEEN = 2.0
CLASSES = 155  # 0: end of a word, 1-26: letters, then the bytes from 128

_CLASS = np.zeros(256, np.int64)
_CLASS[97:123] = np.arange(1, 27)
_CLASS[65:91] = np.arange(1, 27)
_CLASS[128:] = np.arange(27, 155)
_LETTER = _CLASS > 0
_DIGIT = np.isin(np.arange(256), np.arange(48, 58))
_EDGE = ~_LETTER & ~_DIGIT
_SIGN = np.isin(np.arange(256), np.frombuffer("".join(LOOK).encode(), np.uint8))
_PART = np.isin(np.arange(256), np.frombuffer(SEPARATORS.encode(), np.uint8))


def count_trigrams(docs: DataFrame) -> DataFrame:
    """(code, n): byte-class trigrams of all texts; at most CLASSES**3 rows however large the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CLASSES**3, np.int64)
        for b in batches:
            raw, offsets = text_buffers(b.column(0))
            for lo, hi in blocks(offsets, 400_000):
                part = raw[offsets[lo] : offsets[hi]]
                at = np.insert(part, (offsets[lo:hi] - offsets[lo]), 32) if hi - lo else part
                c = _CLASS[np.concatenate([[32, 32], at, [32]])]
                # a boundary seen from two places back is still a boundary: "^^a", "^ab"
                code = c[:-2] * (CLASSES * CLASSES) + c[1:-1] * CLASSES + c[2:]
                np.add.at(total, *np.unique(code, return_counts=True)) if len(code) < 5000 else total.__iadd__(np.bincount(code, minlength=CLASSES**3))
        hit = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(hit), pa.array(total[hit])], names=["code", "n"])

    return docs.select("text").mapInArrow(run, "code long, n long").groupBy("code").agg(F.sum("n").alias("n"))


@dataclass
class CharModel:
    """Log-probabilities of a byte class after two others, interpolated with shorter contexts."""

    counts: InitVar[np.ndarray]
    #: Costs in twelfths of a nat, one byte each: the model travels with every task.
    table: np.ndarray = field(init=False)

    def __post_init__(self, counts: np.ndarray) -> None:
        c = counts.reshape(CLASSES, CLASSES, CLASSES).astype(np.float32)
        c[:, 0, 0] = 0  # nothing follows the end of a word but a beginning
        two, one = c.sum(0), c.sum((0, 1))
        p1 = (one + 0.5) / (one.sum() + 0.5 * CLASSES)
        p2 = (two + 5 * p1) / (two.sum(1, keepdims=True) + 5)
        self.table = np.minimum(-12.0 * np.log((c + 5 * p2) / (c.sum(2, keepdims=True) + 5)), 255).astype(np.uint8)

    def restore(self, token: str) -> str:
        """The best reading of a disguised word (lower case)."""
        slots = lattice(token)
        beam: dict[tuple[int, int], tuple[float, str]] = {(0, 0): (0.0, "")}
        for options in slots:
            new: dict[tuple[int, int], tuple[float, str]] = {}
            for (a, b), (p, out) in beam.items():
                for text, cost in options:
                    x, y, q = a, b, p - cost
                    for byte in text.encode():
                        k = int(_CLASS[byte])
                        q -= float(self.table[x, y, k]) / 12
                        x, y = (y, k) if byte != 32 else (0, 0)
                    if (x, y) not in new or new[x, y][0] < q:
                        new[x, y] = (q, out + text)
            beam = new
        return max((p - float(self.table[a, b, 0]) / 12, out) for (a, b), (p, out) in beam.items())[1]


def lattice(token: str) -> list[list[tuple[str, float]]]:
    """Readings of each part of `token`, with their cost in nats."""
    token, out, i = token.lower(), [], 0
    inner = [c for c in token if c.isalnum()]
    split = sum(c in SEPARATORS for c in token) >= max(1, len(inner) - 2) and len(inner) >= 3
    while i < len(token):
        c = token[i]
        j = i
        while j < len(token) and token[j] == c:
            j += 1
        if c.isalpha():
            out.append([(c, 0.0), (c * 2, 0.5)] if j - i > 2 else [(c * (j - i), 0.0)])
            i = j
        elif c == " ":
            out.append([("", 0.0), (" ", BETWEEN)])  # spaced letters may be several words
            i += 1
        elif split and c in SEPARATORS:
            i += 1
        elif c in LOOK and not c.isdigit() and (i == 0 or j == len(token)):
            out.append([(x, 1.0) for x in LOOK[c]] + [("", 1.0)])  # a sign at an edge may be a letter or nothing
            i = j
        elif c in LOOK:
            out.append([(x, 1.0) for x in LOOK[c]] + ([(c, 4.0)] if not c.isdigit() else [(c, 6.0)]))
            i += 1
        else:
            out.append([(c, 0.0)])
            i += 1
    return out


def _strip(low: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans without the ASCII marks at their edges; a word of marks only becomes empty."""
    s, e = s.copy(), e.copy()
    go = np.arange(len(s))
    while len(go):
        go = go[(s[go] < e[go])]
        go = go[_EDGE[low[e[go] - 1]]]
        e[go] -= 1
    go = np.arange(len(s))
    while len(go):
        go = go[(s[go] < e[go])]
        go = go[_EDGE[low[s[go]]]]
        s[go] += 1
    return s, e


def restored_words(raw: np.ndarray, offsets: np.ndarray, model: CharModel, known: dict[str, str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of all words after restoring: word hashes and those of their beginnings (words x 3), the row of
    each, and the hash of the word before it.  `known` keeps readings from block to block."""
    low = LOWER[raw]
    starts, ends, first = word_spans(low, offsets)
    row = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    s, e = _strip(low, starts, ends)
    total = lambda flags: np.concatenate([[0], np.cumsum(flags)])
    letters, signs, parts = total(_LETTER[low]), total(_SIGN[low]), total(_PART[low])
    run = np.zeros(len(low), bool)
    run[2:] = (low[2:] == low[1:-1]) & (low[1:-1] == low[:-2]) & _LETTER[low[2:]] & (low[2:] < 128)
    runs = total(run)
    inside = lambda t, a, b: t[np.maximum(b, a)] - t[a]
    n_letters = inside(letters, s, e)
    odd = (n_letters >= 1) & (inside(signs, s, e) > 0) & (e - s >= 3)
    odd |= inside(runs, np.minimum(s + 2, e), e) > 0
    odd |= (inside(parts, s, e) >= 2) & (n_letters >= 3) & (inside(parts, s, e) >= n_letters - 2)
    # signs at the edges that may be letters; a mark of exclamation at the end is one
    s2, e2 = s.copy(), e.copy()
    if len(s):
        front, back = low[np.maximum(s - 1, 0)], low[np.minimum(e, len(low) - 1)]
        s2 -= (s > starts) & (n_letters >= 2) & _SIGN[front] & ~_DIGIT[front]
        e2 += (e < ends) & (n_letters >= 2) & _SIGN[back] & ~_DIGIT[back] & (back != 33)
    odd |= (s2 < s) | (e2 > e)
    # spacing: three or more words of one letter or sign in a row
    one = (ends - starts == 1) & (_LETTER[low[starts]] | _SIGN[low[starts]]) if len(s) else np.zeros(0, bool)
    begin = one.copy()
    begin[1:] &= ~one[:-1] | (row[1:] != row[:-1])
    heads = np.flatnonzero(begin)
    texts: list[str] = []
    where: list[int] = []
    for k in heads.tolist():
        z = k
        while z < len(one) and one[z] and row[z] == row[k]:
            z += 1
        if z - k >= 3:
            texts.append(" ".join(chr(low[starts[x]]) for x in range(k, z)))
            where.append(k)
    for k in np.flatnonzero(odd).tolist():
        texts.append(low[s2[k] : e2[k]].tobytes().decode("utf-8", "replace"))
        where.append(k)
    fresh = [t for t in dict.fromkeys(texts) if t not in known]
    if len(known) > 300_000:
        known.clear()
        fresh = list(dict.fromkeys(texts))
    for t in fresh:
        known[t] = model.restore(t)
    feats = [span_hash(low, s, e), *(np.where(e - s >= p, span_hash(low, s, np.minimum(s + p, e)) ^ np.uint64(p), np.uint64(0)) for p in PREFIXES)]
    before = np.concatenate([np.zeros(min(1, len(s)), np.uint64), feats[0][:-1]])
    if texts:
        new = [(w.encode(), k) for t, k in zip(texts, where) for w in known[t].split(" ") if w]
        new, where = [w for w, _ in new], [k for _, k in new]
        data = np.frombuffer(b"".join(new), np.uint8)
        b = np.cumsum([len(x) for x in new])
        a = b - np.array([len(x) for x in new])
        more = [span_hash(data, a, b), *(np.where(b - a >= p, span_hash(data, a, np.minimum(a + p, b)) ^ np.uint64(p), np.uint64(0)) for p in PREFIXES)]
        feats = [np.concatenate(x) for x in zip(feats, more)]
        row, before = (np.concatenate([x, x[np.array(where, int)]]) for x in (row, before))
    return np.column_stack(feats), row, before


def _features(batches: Iterator[pa.RecordBatch], model: CharModel, column: int):
    known: dict[str, str] = {}
    for b in batches:
        raw, offsets = text_buffers(b.column(column))
        for lo, hi in blocks(offsets, 400_000):
            feats, row, before = restored_words(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], model, known)
            yield b, lo, hi, feats, row, before


def learn_lexicon(docs: DataFrame, labels: DataFrame, label: str, model: CharModel, most: int = LABELLED) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of sure words and beginnings, and their posteriors."""
    own = labels.select(F.col("doc_id").alias("__id"), F.col(label).cast("int").alias("y")).where("y in (0, 1) and __id is not null")
    own = own.orderBy(F.xxhash64("__id"), "y").limit(most)
    marked = lambda y: docs.select("doc_id", "text").join(F.broadcast(own.where(F.col("y") == y)), F.col("doc_id") == F.col("__id")).select("text")

    def count(wanted: np.ndarray | None):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found: list[np.ndarray] = []
            seen: list[tuple[np.ndarray, np.ndarray]] = []
            rows = 0

            def summed() -> pa.RecordBatch:
                k, n = np.unique(np.concatenate(found), return_counts=True)
                h, bits = (np.concatenate(x) for x in zip(*seen))
                order = np.argsort(h, kind="stable")
                bits = np.bitwise_or.reduceat(bits[order], np.searchsorted(h[order], k)) if len(k) else bits
                return pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(n), pa.array(bits.view(np.int64))], names=["h", "n", "bits"])

            for _, lo, hi, feats, row, before in _features(batches, model, 0):
                rows += hi - lo
                for f in feats.T:
                    keep = f != 0
                    if wanted is not None:
                        keep &= _among(f, wanted)[0]
                    h = f[keep] >> np.uint64(20)
                    found.append(np.unique((row[keep].astype(np.uint64) << np.uint64(44)) | h) & np.uint64((1 << 44) - 1))
                    seen.append((h, np.uint64(1) << (before[keep] & np.uint64(63))))
                if sum(map(len, found)) > 2_000_000:
                    yield summed()
                    found, seen = [], []
            if found:
                yield summed()
            yield pa.RecordBatch.from_arrays([pa.array([-1]), pa.array([rows]), pa.array([0])], names=["h", "n", "bits"])

        return run

    def tally(y: int, wanted: np.ndarray | None) -> DataFrame:
        return marked(y).mapInArrow(count(wanted), "h long, n long, bits long").groupBy("h").agg(F.sum("n").alias("n"), F.bit_count(F.bit_or("bits")).alias("bits"))

    # in copies of one text a word follows the same words; linear counting of the words before tells them apart
    around = F.when(F.col("bits") >= 63, 256.0).otherwise(-64.0 * F.log1p(-F.col("bits") / 64.0))
    varied = (F.col("h") == -1) | (F.col("n") >= LEAST_TOXIC) & (around >= CONTEXTS * F.least("n", F.lit(64)))
    toxic = {r.h: r.n for r in tally(1, None).where(varied).collect()}
    n_toxic = toxic.pop(-1, 0)
    if not toxic:
        return np.zeros(0, np.uint64), np.zeros(0)
    keys = np.array(sorted(toxic), np.uint64)
    clean = {r.h: r.n for r in tally(0, keys).collect()}
    n_clean = clean.pop(-1, 0)
    base = n_toxic / max(1, n_toxic + n_clean)
    t = np.array([toxic[int(k)] for k in keys], float)
    c = np.array([clean.get(int(k), 0) for k in keys], float)
    p = (t + PRIOR * base) / (t + c + PRIOR)
    sure = (p >= SURE) & (t >= LEAST_SHARE * n_toxic) & (c <= IMPURE * (t + c))
    return keys[sure], p[sure]


def _among(f: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether each hash (its upper 44 bits) is among the sorted keys, and where; a bit table first."""
    short = f >> np.uint64(20)
    sieve = np.zeros(1 << 20, bool)
    sieve[(keys & np.uint64((1 << 20) - 1)).astype(np.int64)] = True
    hit = sieve[(short & np.uint64((1 << 20) - 1)).astype(np.int64)]
    at = np.flatnonzero(hit)
    place = np.minimum(np.searchsorted(keys, short[at]), len(keys) - 1)
    ok = keys[place] == short[at]
    out = np.zeros(len(f), bool)
    out[at[ok]] = True
    return out, place[ok]


def score(docs: DataFrame, model: CharModel, keys: np.ndarray, posterior: np.ndarray) -> DataFrame:
    """doc_id and score of each row of `docs` (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b, lo, hi, feats, row, _ in _features(batches, model, 1):
            best = np.zeros(len(feats))
            for f in feats.T:
                if len(keys):
                    hit, place = _among(f, keys)
                    best[hit] = np.maximum(best[hit], posterior[place])
            at = np.flatnonzero(best)
            # a word counts once a text
            pair = np.unique(np.column_stack([row[at], feats[at, 0].view(np.int64)]), axis=0, return_index=True)[1]
            at = at[pair]
            logs = np.bincount(row[at], weights=np.log(best[at] / (1.0001 - best[at])), minlength=hi - lo)
            yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(1.0 / (1.0 + np.exp(DOUBT - np.minimum(logs, 500.0))))], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double")


def char_model(docs: DataFrame) -> CharModel:
    counts = np.zeros(CLASSES**3, np.int64)
    for r in count_trigrams(docs).collect():  # at most CLASSES**3 rows
        counts[r.code] = r.n
    return CharModel(counts)


def classify(docs: DataFrame, labels: DataFrame, held_out: Column, label: str = "toxic", threshold: float = 0.3) -> DataFrame:
    """Per row of `docs`: doc_id, held_out, score, predicted.  Only labels of rows not held out are read."""
    model = char_model(docs)
    keys, posterior = learn_lexicon(docs, labels.where(~F.coalesce(held_out, F.lit(True))), label, model)
    out = score(docs, model, keys, posterior)
    return out.select("doc_id", F.coalesce(held_out, F.lit(True)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
