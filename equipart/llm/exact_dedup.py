"""Exact deduplication by an exchange of Golomb-coded fingerprints.

1. Every part (a task's rows) hashes its normalised texts and keeps one narrow record a row.
2. It sends each owner (a range of fingerprints) its distinct fingerprints, sorted and Golomb-Rice coded.
3. An owner answers each part with a bitmap: which of its fingerprints some other part holds too, or itself twice.
   The part opens it beside the code it has sent.
4. Only suspects (a set bit, or a repeat inside the part) have their texts shuffled.  They are grouped by the
   normalised bytes themselves, so equality is proved by content; copies collapse before the shuffle.

Defined cases: a null text is the empty text; texts that are empty after normalising are equal to each
other; a null doc_id sorts after all others; repeated rows count as rows of their group; other columns
are left aside; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_table, keep_table, small

#: Fingerprints an owner is meant to receive.
OWNER_ROWS = 4_000_000
#: Beyond so many suspect fingerprints they are joined by a shuffle, not broadcast (8 bytes each).
BROADCAST_ROWS = 2_000_000
BLANKS = r"[\x20\x09-\x0D]+"


def rice_encode(values: np.ndarray, bits: int) -> bytes:
    """Golomb-Rice code (divisor 2**bits) of sorted distinct unsigned values, as gaps."""
    gaps = np.diff(values, prepend=np.uint64(0))
    high, low = (gaps >> np.uint64(bits)).astype(np.int64), gaps & np.uint64((1 << bits) - 1)
    ends = np.cumsum(high + 1)  # unary part: `high` zeros and a one
    unary = np.zeros(int(ends[-1]) if len(ends) else 0, np.uint8)
    unary[ends - 1] = 1
    tail = ((low[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8).ravel()
    return np.packbits(np.concatenate([unary, tail])).tobytes()


def rice_decode(blob: bytes, count: int, bits: int) -> np.ndarray:
    stream = np.unpackbits(np.frombuffer(blob, np.uint8))
    ones = np.flatnonzero(stream)[:count]
    high = np.diff(ones, prepend=-1) - 1
    start = int(ones[-1]) + 1 if count else 0
    tail = stream[start : start + count * bits].reshape(count, bits).astype(np.uint64)
    low = (tail << np.arange(bits, dtype=np.uint64)).sum(1, dtype=np.uint64)
    return np.cumsum((high.astype(np.uint64) << np.uint64(bits)) | low, dtype=np.uint64)


def rice_bits(count: int, spread: int) -> int:
    """Remainder bits for `count` values spread over `spread`: log2 of the mean gap."""
    return max(1, min(62, int(np.log2(max(2.0, spread / max(1, count))))))


def _codes(owners: int):
    width = (1 << 64) // owners + 1

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: dict[int, list[np.ndarray]] = {}
        for b in batches:
            part, fp = b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False).view(np.uint64)
            for p in np.unique(part):
                parts.setdefault(int(p), []).append(fp[part == p])
        for p, chunks in parts.items():
            found, times = np.unique(np.concatenate(chunks), return_counts=True)
            own = (found // np.uint64(width)).astype(np.int64)
            cut = np.searchsorted(own, np.arange(owners + 1))
            rows = []
            for o in np.flatnonzero(np.diff(cut)):
                mine = found[cut[o] : cut[o + 1]] - np.uint64(int(o) * width)
                bits = rice_bits(len(mine), width)
                again = np.packbits(times[cut[o] : cut[o + 1]] > 1).tobytes()
                rows.append((int(o), p, len(mine), bits, rice_encode(mine, bits), again))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary()))], names=["owner", "part", "n", "bits", "code", "again"])

    def answer(key: tuple, table: pa.Table) -> pa.Table:
        names = ("part", "n", "bits", "code", "again")
        rows = sorted(zip(*(table.column(c).to_pylist() for c in names)), key=lambda r: r[0])
        lists = [rice_decode(code, n, bits) for _, n, bits, code, _ in rows]
        found, times = np.unique(np.concatenate(lists), return_counts=True)
        maps = [(times[np.searchsorted(found, mine)] > 1) | np.unpackbits(np.frombuffer(again, np.uint8), count=n).astype(bool) for (_, n, _, _, again), mine in zip(rows, lists)]
        some = [(r[0], np.packbits(m).tobytes()) for r, m in zip(rows, maps) if m.any()]
        return pa.table({"owner": pa.array([key[0].as_py()] * len(some), pa.int64()), "part": pa.array([p for p, _ in some], pa.int64()), "bitmap": pa.array([m for _, m in some], pa.binary())})

    def open_(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A part's fingerprints whose bits are set in the owner's answer."""
        for b in batches:
            for owner, n, bits, code, bitmap in zip(*(b.column(c).to_pylist() for c in ("owner", "n", "bits", "code", "bitmap"))):
                hit = rice_decode(code, n, bits)[np.unpackbits(np.frombuffer(bitmap, np.uint8), count=n).astype(bool)]
                yield pa.RecordBatch.from_arrays([pa.array((hit + np.uint64(owner * width)).view(np.int64))], names=["fp"])

    return encode, answer, open_


def suspects(records: DataFrame, owners: int) -> DataFrame:
    """Distinct fingerprints that more than one row may hold, by the coded exchange; `records` has part and fp."""
    encode, answer, open_ = _codes(owners)
    coded = keep_table(records.select("part", "fp").mapInArrow(encode, "owner long, part long, n long, bits int, code binary, again binary"), "coded")
    bitmaps = coded.groupBy("owner").applyInArrow(answer, "owner long, part long, bitmap binary")
    # a part and an owner exchange one message each; records in several files of one part send one each and are told by their code
    back = coded.drop("again").join(bitmaps, ["owner", "part"])
    return back.select("owner", "n", "bits", "code", "bitmap").mapInArrow(open_, "fp long").distinct()


def exact_duplicates(docs: DataFrame, owner_rows: int = OWNER_ROWS) -> DataFrame:
    """Per row of `docs` (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", text.alias("text"))
    hashed = rows.select("doc_id", F.length("text").cast("long").alias("chars"), F.regexp_replace("text", BLANKS, "").alias("norm"))
    records = keep_table(
        hashed.select(
            "doc_id", "chars", F.xxhash64("norm").alias("fp"), F.sha2("norm", 256).alias("text_sha256"),
            F.spark_partition_id().cast("long").alias("part"), F.monotonically_increasing_id().alias("rid"),
        ),
        "fingerprints",
    )
    owners = max(2, -(-records.count() // owner_rows))
    doubt = keep_table(suspects(records, owners), "suspects")
    checked = (
        rows.select("doc_id", "text", F.regexp_replace("text", BLANKS, "").alias("norm"))
        .select("doc_id", F.length("text").cast("long").alias("chars"), "norm", F.xxhash64("norm").alias("fp"))
        .join(small(doubt, BROADCAST_ROWS), "fp", "left_semi")
        .groupBy("norm")
        .agg(
            F.count(F.lit(1)).alias("group_size"),
            # most code points first, then the smallest id, nulls last
            F.min(F.struct((-F.col("chars")).alias("c"), F.col("doc_id").isNull().alias("z"), F.col("doc_id").alias("d"))).alias("best"),
        )
        .where("group_size > 1")
        .select(F.sha2("norm", 256).alias("text_sha256"), "group_size", F.col("best.d").alias("keep_id"), F.col("best.c").alias("best_c"))
    )
    groups = keep_table(checked, "equal_groups")
    drop_table(doubt)
    placed = records.join(groups, "text_sha256", "left")
    best = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (-F.col("chars") == F.col("best_c"))
    # rows equal in id and length too: the first written stays
    ties = placed.where(F.col("group_size").isNotNull() & best).groupBy("text_sha256").agg(F.min("rid").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    ties = keep_table(ties.select(F.col("text_sha256").alias("tied"), "first"), "ties")
    marked = placed.join(small(ties, BROADCAST_ROWS), F.col("text_sha256") == F.col("tied"), "left")
    return marked.select(
        "doc_id",
        F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (F.col("group_size").isNull() | best & (F.col("first").isNull() | (F.col("first") == F.col("rid")))).alias("kept"),
        "text_sha256",
    )


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that stay, one a group, with all their columns."""
    verdict = keep_table(exact_duplicates(docs).where("group_size > 1"), "verdict")
    sha = F.sha2(F.regexp_replace(F.coalesce(F.col("text"), F.lit("")), BLANKS, ""), 256)
    rows = docs.withColumn("__sha", sha).withColumn("__chars", F.length(F.coalesce(F.col("text"), F.lit(""))))
    stay = verdict.where("kept").select(F.col("text_sha256").alias("__of"), F.col("doc_id").alias("__id")).distinct()
    # a row goes if its group has another keeper, or if it is a shorter or a further row under the keeper's id
    many = verdict.where("not kept").select("text_sha256").distinct().withColumnRenamed("text_sha256", "__many")
    lone = rows.join(small(many, BROADCAST_ROWS), F.col("__sha") == F.col("__many"), "left_anti")
    heads = rows.join(small(stay, BROADCAST_ROWS), (F.col("__sha") == F.col("__of")) & F.col("doc_id").eqNullSafe(F.col("__id"))).drop("__of", "__id")
    heads = heads.join(small(many, BROADCAST_ROWS), F.col("__sha") == F.col("__many"), "left_semi")
    if not verdict.where("not kept and doc_id <=> keep_id").isEmpty():
        row, order = F.struct(*[F.col(f"`{c}`") for c in docs.columns]), F.struct((-F.col("__chars")).alias("c"), F.xxhash64(*[F.col(f"`{c}`") for c in docs.columns]).alias("h"))
        first = heads.groupBy("__sha").agg(F.min_by(row, order).alias("__row"))
        return lone.drop("__sha", "__chars").unionByName(first.select("__row.*"))
    return lone.unionByName(heads).drop("__sha", "__chars")
