"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Statistics come from whole texts, vectorised over buffers.  Class means and covariances are one Spark
aggregation over the labelled training rows; covariances are shrunk to the pooled one and to its diagonal.
The Cholesky factors are made once and kept in the model; a score is the logistic of the difference of
Mahalanobis log-densities with log priors.

Defined cases: a null or empty text has the statistics of no words and gets a score; a null doc_id is held
out if its crc32 is null (it can't be joined to a label anyway); labels that are null or whose document is
missing are left aside; a doc_id with two labels counts twice; without both classes every score is the
training rate (0.5 without rows); repeated rows are rows; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import keep_table
from .textcore import IS_SPACE, blocks, shingle_hash, span_hash, text_buffers, word_spans

NAMES = ("words", "word_length", "length_spread", "symbols", "upper", "digits", "marks", "distinct", "runs", "windows", "lines", "line_words")
SHRINK, RIDGE = 0.1, 0.05
_SYMBOL = np.isin(np.arange(256), np.frombuffer(b"#*$%&|<>", np.uint8))
_MARK = np.isin(np.arange(256), np.frombuffer(b".,;:!?", np.uint8))
_UPPER, _DIGIT = (np.isin(np.arange(256), np.arange(*r)) for r in ((65, 91), (48, 58)))
_LATER = np.isin(np.arange(256), np.arange(128, 192))  # bytes after the first of a code point


def _per_row(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=total[1:])
    return np.diff(total[offsets])


def _repeats(keys: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per row: distinct keys, and keys that occur twice or more (each occurrence counted)."""
    rows = len(first) - 1
    row = np.repeat(np.arange(rows, dtype=np.uint64), np.diff(first))
    k = np.sort((row << np.uint64(44)) | (keys >> np.uint64(20)))  # a block has under 2**20 rows
    new = np.ones(len(k), bool)
    new[1:] = k[1:] != k[:-1]
    again = ~new
    again[:-1] |= ~new[1:]
    at = (k >> np.uint64(44)).astype(np.int64)
    return np.bincount(at[new], minlength=rows), np.bincount(at[again], minlength=rows)


def statistics(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of transformed statistics a text, in the order of NAMES."""
    starts, ends, first = word_spans(raw, offsets)
    words = np.diff(first)
    n = np.maximum(words, 1)
    chars = np.maximum(_per_row(~IS_SPACE[raw] & ~_LATER[raw], offsets), 1)
    seen = np.concatenate([[0], np.cumsum(~_LATER[raw])])
    size = (seen[ends] - seen[starts]).astype(float)
    sums = np.concatenate([[0.0], np.cumsum(size)])
    squares = np.concatenate([[0.0], np.cumsum(size * size)])
    mean = np.diff(sums[first]) / n
    spread = np.sqrt(np.maximum(np.diff(squares[first]) / n - mean * mean, 0))
    h = span_hash(raw, starts, ends)
    distinct, _ = _repeats(h, first)
    same = np.zeros(len(h), bool)
    same[1:] = h[1:] == h[:-1]
    same[first[:-1][first[:-1] < len(h)]] = False
    runs = _per_row(same, first)
    w, w_first = shingle_hash(h, first, 3)
    _, again = _repeats(w, w_first)
    # lines: their first words' hashes stand for them together with their lengths
    line_of = np.concatenate([[0], np.cumsum(raw == 10)])[starts]
    opens = np.ones(len(starts), bool)
    opens[1:] = line_of[1:] != line_of[:-1]
    opens[first[:-1][first[:-1] < len(starts)]] = True
    lines = _per_row(opens, first)
    heads = np.flatnonzero(opens)
    tails = np.append(heads[1:], len(starts))
    l_first = np.concatenate([[0], np.cumsum(lines)])
    line_keys = span_hash(raw, starts[heads], ends[tails - 1]) if len(heads) else np.zeros(0, np.uint64)
    l_distinct, _ = _repeats(line_keys, l_first)
    share = lambda x, of: np.sqrt(x / of)
    return np.column_stack([
        np.log1p(words), np.log1p(mean), np.log1p(spread),
        np.log1p(100.0 * _per_row(_SYMBOL[raw], offsets) / chars), share(_per_row(_UPPER[raw], offsets), chars), share(_per_row(_DIGIT[raw], offsets), chars),
        share(_per_row(_MARK[raw], offsets), n), np.log1p(distinct) / np.log1p(n), share(runs, n),
        share(again, np.maximum(np.diff(w_first), 1)), share(lines - l_distinct, np.maximum(lines, 1)), np.log1p(words / np.maximum(lines, 1)),
    ])


def _stats_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        raw, offsets = text_buffers(b.column(1))
        for lo, hi in blocks(offsets, 400_000):
            for a in range(lo, hi, 1 << 19):
                z = min(hi, a + (1 << 19))
                x = statistics(raw[offsets[a] : offsets[z]], offsets[a : z + 1] - offsets[a])
                yield pa.RecordBatch.from_arrays([b.column(0).slice(a, z - a), *(pa.array(c) for c in x.T)], names=["doc_id", *NAMES])


def document_statistics(docs: DataFrame) -> DataFrame:
    """doc_id and the statistics of each row of `docs` (doc_id, text)."""
    schema = "doc_id long, " + ", ".join(f"{n} double" for n in NAMES)
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_stats_task, schema)


@dataclass(frozen=True)
class Discriminant:
    """Means, inverses of the Cholesky factors, log determinants and log priors of class 0 and 1."""

    means: tuple[np.ndarray, np.ndarray]
    whiten: tuple[np.ndarray, np.ndarray]
    offset: tuple[float, float]
    rate: float

    def score(self, x: np.ndarray) -> np.ndarray:
        if not len(self.means):
            return np.full(len(x), self.rate)
        logs = [c - 0.5 * (((x - m) @ w.T) ** 2).sum(1) for m, w, c in zip(self.means, self.whiten, self.offset)]
        return 1.0 / (1.0 + np.exp(np.clip(logs[0] - logs[1], -500, 500)))


def fit(stats: DataFrame, labels: DataFrame, label: str, shrink: float = SHRINK, ridge: float = RIDGE) -> Discriminant:
    """Class moments by one aggregation; two rows reach the driver."""
    pairs = [(i, j) for i in range(len(NAMES)) for j in range(i + 1)]
    own = labels.select("doc_id", F.col(label).cast("int").alias("__y")).where("__y in (0, 1)")
    moments = stats.join(own, "doc_id").groupBy("__y").agg(
        F.count(F.lit(1)).alias("n"), *[F.avg(n).alias(f"m{i}") for i, n in enumerate(NAMES)], *[F.covar_pop(NAMES[i], NAMES[j]).alias(f"c{i}_{j}") for i, j in pairs]
    )
    got = {r["__y"]: r for r in moments.collect()}
    total = sum(r["n"] for r in got.values())
    if len(got) < 2:
        rate = 0.5 if not total else (got[1]["n"] if 1 in got else 0) / total
        return Discriminant((), (), (), rate)
    means = [np.array([got[k][f"m{i}"] for i in range(len(NAMES))]) for k in (0, 1)]
    covs = []
    for k in (0, 1):
        c = np.zeros((len(NAMES),) * 2)
        for i, j in pairs:
            c[i, j] = c[j, i] = got[k][f"c{i}_{j}"]
        covs.append(c)
    pooled = sum(got[k]["n"] * covs[k] for k in (0, 1)) / total
    whiten, offset = [], []
    for k in (0, 1):
        near = min(0.9, shrink + len(NAMES) / got[k]["n"])  # a small class leans on the pooled covariance
        c = (1 - near) * covs[k] + near * pooled
        c = (1 - ridge) * c + ridge * np.diag(np.diag(pooled) + 1e-4)
        low = np.linalg.cholesky(c)
        whiten.append(np.linalg.inv(low))
        offset.append(float(np.log(got[k]["n"] / total) - np.log(np.diag(low)).sum()))
    return Discriminant(tuple(means), tuple(whiten), tuple(offset), got[1]["n"] / total)


def score(stats: DataFrame, model: Discriminant) -> DataFrame:
    """doc_id and score of each row of `stats`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = np.column_stack([b.column(n).to_numpy(zero_copy_only=False) for n in NAMES])
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(model.score(x))], names=["doc_id", "score"])

    return stats.select("doc_id", *NAMES).mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, held_out: Column, label: str = "quality", threshold: float = 0.3) -> DataFrame:
    """Per row of `docs`: doc_id, held_out, score, predicted.  Only labels of rows not held out are read."""
    stats = keep_table(document_statistics(docs), "quality_statistics")
    model = fit(stats, labels.where(~F.coalesce(held_out, F.lit(True))), label)
    return score(stats, model).select("doc_id", F.coalesce(held_out, F.lit(True)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
