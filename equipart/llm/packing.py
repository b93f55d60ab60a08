"""Best-fit packing of token pieces into sequences by hierarchical residual packing.

Each task tokenises its documents, cuts them into pieces of at most `capacity` ids and packs its pieces by
best fit, longest first.  Bins that are nearly full are done.  The underfull ones become items: groups of
`fan_in` tasks pack them again, then groups of groups, up to one.  A group sees its bins as counts of each fill
(at most `capacity` rows a member), packs those, and tells the moves as ranges; so all underfull bins go up.

Defined cases: a null or empty text is one piece holding the closing id; a text of any length is cut whole;
repeated rows are packed each; a null doc_id stays null; other columns are left aside; an empty table gives
no rows.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_table, small
from .textcore import LOWER, blocks, release, span_hash, text_buffers, word_spans

CAPACITY = 2048
#: A bin with no more than this many free places is done.
SLACK = 8
FAN_IN = 8
#: Words that a worker's table may hold before it starts anew (some 50 bytes each).
TABLE_WORDS = 1_500_000
#: Ranges of moved bins up to which they are broadcast (some 100 bytes each).
MOVES = 200_000
#: Pieces packed at once inside a task; a longer task packs several such runs.
LOCAL_PIECES = 500_000
_PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, offset long, fill long, part long, nth long"


class WordIds:
    """Token ids of words under a `tokenizers` file, with a bounded table of the words met so far, by their SipHash.

    The text is cut at white space, and a final mark after a letter is a word of its own: this tokenizer's
    pattern never joins tokens across these cuts, and it ignores the case of A-Z.  A text that may hold one of the special
    strings is encoded whole instead.
    """

    MARKS = np.isin(np.arange(256), np.frombuffer(b".,;:!?", np.uint8))

    def __init__(self, path: str, most_words: int = TABLE_WORDS):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core; its threads would wait on each other
        self.tokenizer, self.most = Tokenizer.from_file(path), most_words
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(0, np.uint64)
        self.starts, self.counts, self.flat = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint32)
        self.slots, self.mask = np.full(1 << 12, -1, np.int32), np.uint64((1 << 12) - 1)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Index of each hash in the table, or -1 (open addressing, all probes at once)."""
        out = np.full(len(h), -1, np.int64)
        if not len(self.keys):
            return out
        todo, at = np.arange(len(h)), h & self.mask
        while len(todo):
            got = self.slots[at]
            hit = (got >= 0) & (self.keys[np.maximum(got, 0)] == h[todo])
            out[todo[hit]] = got[hit]
            go = ~hit & (got >= 0)
            todo, at = todo[go], (at[go] + np.uint64(1)) & self.mask
        return out

    def add(self, keys: np.ndarray, words: list[str]) -> None:
        ids = []
        for a in range(0, len(words), 2_000):  # an encoding is far larger than its ids
            ids += [e.ids for e in self.tokenizer.encode_batch_fast(words[a : a + 2_000], add_special_tokens=False)]
        counts = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter((i for x in ids for i in x), np.uint32, int(counts.sum()))
        first = len(self.keys)
        self.keys = np.concatenate([self.keys, keys])
        self.starts = np.concatenate([self.starts, len(self.flat) + np.cumsum(counts) - counts])
        self.counts, self.flat = np.concatenate([self.counts, counts]), np.concatenate([self.flat, flat])
        new = np.arange(first, len(self.keys))
        if 2 * len(self.keys) > len(self.slots):
            size = 1 << int(4 * len(self.keys) - 1).bit_length()
            self.slots, self.mask, new = np.full(size, -1, np.int32), np.uint64(size - 1), np.arange(len(self.keys))
        at = self.keys[new] & self.mask
        while len(new):
            free = self.slots[at] < 0
            self.slots[at[free]] = new[free]
            go = self.slots[at] != new
            new, at = new[go], (at[go] + np.uint64(1)) & self.mask

    def encode(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows in one array, and the first of each row (n+1)."""
        low = LOWER[raw]
        starts, ends, first = word_spans(low, offsets)
        if len(starts):
            last, before, third = low[ends - 1], low[np.maximum(ends - 2, 0)], low[np.maximum(ends - 3, 0)]
            letter = (before >= 97) & (before <= 122) | (third == 0xC3) & (before >= 0x80) & (before != 0x97) & (before != 0xB7)
            marked = (ends - starts > 1) & self.MARKS[last] & letter
            # each marked word becomes two spans
            k = np.cumsum(1 + marked)
            s, e = np.empty(k[-1], np.int64), np.empty(k[-1], np.int64)
            at = k - 1 - marked
            s[at], e[at] = starts, ends - marked
            s[k[marked] - 1], e[k[marked] - 1] = ends[marked] - 1, ends[marked]
            first = np.concatenate([[0], k])[first]
            h = span_hash(low, s, e)
            index = self.find(h)
            new = np.flatnonzero(index < 0)
            if len(new):
                if len(self.keys) > self.most:
                    self.clear()
                    new = np.arange(len(h))
                keys, one = np.unique(h[new], return_index=True)
                one = new[one]
                self.add(keys, [low[a:b].tobytes().decode("utf-8", "replace") for a, b in zip(s[one], e[one])])
                index = self.find(h)
            counts = self.counts[index]
            ends_ = np.cumsum(counts)
            begin = ends_ - counts
            ids = self.flat[np.repeat(self.starts[index] - begin, counts) + np.arange(ends_[-1])]
            row = np.concatenate([[0], ends_])[first]
        else:
            ids, row = np.zeros(0, np.uint32), np.zeros(len(offsets), np.int64)
        if b"<|" in raw.tobytes():
            parts = []
            for i in range(len(offsets) - 1):
                text = raw[offsets[i] : offsets[i + 1]].tobytes()
                parts.append(np.array(self.tokenizer.encode(text.decode(), add_special_tokens=False).ids, np.uint32) if b"<|" in text else ids[row[i] : row[i + 1]])
            return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        return ids, row


_tables: dict[str, WordIds] = {}


def best_fit(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin number and place of each item, longest first into the fullest bin that still holds it."""
    bins, places = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    free: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask, made = 0, 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        fits = mask >> n
        if fits:
            room = n + (fits & -fits).bit_length() - 1
            b = free[room].pop()
            if not free[room]:
                mask &= ~(1 << room)
        else:
            room, b = capacity, made
            made += 1
        bins[i], places[i] = b, capacity - room
        free[room - n].append(b)
        mask |= 1 << (room - n)
        if not room - n:
            mask &= ~1
    return bins, places


def _pack_task(path: str, capacity: int, end_id: int, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        table = _tables.setdefault(path, _tables.get(path) or WordIds(path))  # one a worker, kept from task to task
        held: list[tuple] = []
        count, first_bin = 0, 0
        same = np.zeros(capacity + 1, np.int64)  # bins so far of each fill

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held, count, first_bin
            if not held:
                return
            doc, valid, piece, start, length, crc = (np.concatenate([h[k] for h in held]) for k in range(6))
            ids = [x for h in held for x in h[6]] if with_ids else None
            bins, places = best_fit(length, capacity)
            fill = np.bincount(bins, weights=length).astype(np.int64)
            order, number = np.argsort(fill, kind="stable"), np.bincount(fill, minlength=capacity + 1)
            nth = np.empty(len(fill), np.int64)
            nth[order] = np.arange(len(fill)) - np.repeat(np.cumsum(number) - number, number) + np.repeat(same, number)
            same[:] += number
            for a in range(0, len(doc), 20_000):
                z = slice(a, a + 20_000)
                cols = [pa.array(doc[z], mask=~valid[z]), pa.array(piece[z].astype(np.int32)), *(pa.array(x[z]) for x in (start, length, crc, (part << 32) + first_bin + bins, places, fill[bins])), pa.array(np.full(len(doc[z]), part)), pa.array(nth[bins[z]])]
                names = [x.split()[0] for x in _PIECE.split(",")]
                if with_ids:
                    cols, names = [*cols, pa.array(ids[z], pa.list_(pa.int32()))], [*names, "ids"]
                yield pa.RecordBatch.from_arrays(cols, names=names)
            first_bin += len(fill)
            held, count = [], 0

        for b in batches:
            ids_col = b.column(0)
            valid_all = ~np.asarray(ids_col.is_null())
            doc_all = ids_col.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            raw, offsets = text_buffers(b.column(1))
            for lo, hi in blocks(offsets, 1_000_000):
                ids, row = table.encode(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                n = np.diff(row) + 1
                pieces = -(-n // capacity)
                of = np.repeat(np.arange(hi - lo), pieces)
                piece = np.arange(len(of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
                start = piece * capacity
                length = np.minimum(n[of] - start, capacity)
                whole = np.insert(ids, row[1:], end_id).astype("<u4")
                base = row[:-1] + np.arange(hi - lo)
                view = memoryview(whole.tobytes())
                at = 4 * (base[of] + start)
                crc = np.fromiter((zlib.crc32(view[a : a + 4 * m]) for a, m in zip(at.tolist(), length.tolist())), np.int64, len(of))
                cut = [whole[a // 4 : a // 4 + m].astype(np.int32) for a, m in zip(at, length)] if with_ids else []
                held.append((doc_all[lo + of], valid_all[lo + of], piece, start, length, crc, cut))
                count += len(of)
            if count >= LOCAL_PIECES:
                yield from flush()
        yield from flush()
        release()

    return run


def fit_counts(items: list[tuple[int, int, int]], capacity: int) -> tuple[list[tuple], list[tuple]]:
    """Best fit, longest first, of items given as (length, group, count), in runs of equal items and equal bins.

    Returns placements (group, length, first item, items, first bin, items a bin, place of a bin's first), each of
    consecutive items laid into consecutive bins, and the bins as runs (first bin, bins, fill)."""
    free: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]
    mask, made, placed = 0, 0, []
    for n, group, count in sorted(items, key=lambda x: (-x[0], x[1])):
        done = 0
        while done < count:
            fits = mask >> n
            if fits:
                room = n + (fits & -fits).bit_length() - 1
                first, bins = free[room].pop()
            else:
                room, first, bins = capacity, made, count
            each = min(room // n, count - done)  # equal items fill the fullest bin that holds them before another
            use = min(bins, max(1, (count - done) // each))
            if not fits:
                made += use
            elif use < bins:
                free[room].append((first + use, bins - use))
            if not free[room]:
                mask &= ~(1 << room)
            placed.append((group, n, done, use * each, first, each, capacity - room))
            done += use * each
            left = room - n * each
            free[left].append((first, use))
            if left:
                mask |= 1 << left
    return placed, sorted((first, bins, capacity - room) for room, runs in enumerate(free) for first, bins in runs)


_MOVE = "g long, fill long, low long, high long, first long, each long, at0 long, g2 long, fill2 long, nth2 long, active boolean"


def _merge(capacity: int, slack: int, level: int, last: bool):
    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        """Moves of one group's bins, told by ranges of equal bins: a histogram however many bins there are."""
        parent = int(pdf["parent"].iloc[0])
        placed, bins = fit_counts(list(zip(pdf["fill"].tolist(), pdf["g"].tolist(), pdf["n"].tolist())), capacity)
        starts = np.array([b[0] for b in bins])
        seen: dict[int, int] = {}
        nth = []
        for _, n, fill in bins:
            nth.append(seen.get(fill, 0))
            seen[fill] = nth[-1] + n
        out = []
        for group, n, low, count, first, each, at in placed:
            k = int(np.searchsorted(starts, first, side="right")) - 1
            here, end = first, first + count // each
            while here < end:
                begin, size, fill = bins[k]
                to = min(end, begin + size)
                name = (level << 58) + (parent << 32) + here
                out.append((group, n, low + (here - first) * each, low + (to - first) * each, name, each, at, parent, fill, nth[k] + here - begin, fill < capacity - slack and not last))
                here, k = to, k + 1
        return pd.DataFrame(out, columns=[c.split()[0] for c in _MOVE.split(",")])

    return pack


def pack_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = 0, slack: int = SLACK, fan_in: int = FAN_IN, with_ids: bool = False) -> DataFrame:
    """Per piece of `docs` (doc_id, text): doc_id, piece, start, length, ids_crc32, sequence_id, offset, and ids if wished."""
    schema = _PIECE + (", ids array<int>" if with_ids else "")
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text"))
    local = keep_table(rows.mapInArrow(_pack_task(tokenizer_path, capacity, end_id, with_ids), schema), "pieces")
    top = local.agg(F.max("part")).first()[0]
    # a bin's first piece stands for it; of equal fills in a group a bin is known by its number
    active = local.where((F.col("fill") < capacity - slack) & (F.col("offset") == 0))
    active = active.select("bin", F.col("bin").alias("cur"), F.lit(0).cast("long").alias("at"), "fill", F.col("part").alias("g"), "nth")
    done, groups, level = [], (top or 0) + 1, 0
    while level == 0 or groups > 1:
        level, last = level + 1, groups <= fan_in
        counts = active.groupBy("g", "fill").agg(F.count(F.lit(1)).alias("n")).withColumn("parent", F.floor(F.col("g") / fan_in).cast("long"))
        moves = keep_table(counts.groupBy("parent").applyInPandas(_merge(capacity, slack, level, last), _MOVE), "bin_moves")
        on = [active["g"] == moves["g"], active["fill"] == moves["fill"], active["nth"] >= moves["low"], active["nth"] < moves["high"]]
        t = F.col("nth") - F.col("low")
        step = active.join(small(moves, MOVES), on).select(
            "bin", (F.col("first") + F.floor(t / F.col("each"))).cast("long").alias("cur"), (F.col("at") + F.col("at0") + F.pmod(t, F.col("each")) * moves["fill"]).alias("at"),
            F.col("fill2").alias("fill"), F.col("g2").alias("g"), (F.col("nth2") + F.floor(t / F.col("each"))).cast("long").alias("nth"), "active",
        )
        step = keep_table(step, "merged_bins")
        done.append(step.where("not active"))
        active, groups = step.where("active").drop("active"), -(-groups // fan_in)
    moved = done[0]
    for d in done[1:]:
        moved = moved.unionByName(d)
    out = local.join(moved.select("bin", "cur", "at"), "bin", "left").withColumn("sequence_id", F.coalesce("cur", "bin")).withColumn("offset", F.col("offset") + F.coalesce("at", F.lit(0)))
    return out.drop("bin", "cur", "at", "fill", "part", "nth")


def packed_sequences(docs: DataFrame, tokenizer_path: str, **options) -> DataFrame:
    """One row a sequence: sequence_id, length, ids (array of int) and its pieces (doc_id, piece, offset)."""
    pieces = pack_pieces(docs, tokenizer_path, with_ids=True, **options)
    of = F.sort_array(F.collect_list(F.struct("offset", "doc_id", "piece", "ids")))
    rows = pieces.groupBy("sequence_id").agg(F.sum("length").alias("length"), of.alias("parts"))
    return rows.select("sequence_id", "length", F.flatten(F.col("parts.ids")).alias("ids"), F.transform("parts", lambda p: F.struct(p["doc_id"], p["piece"], p["offset"])).alias("pieces"))
