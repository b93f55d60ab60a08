"""Near-duplicate documents by a MinHash LSH forest.

1. A text becomes its set of 5-word shingles (64-bit hashes) and 144 min-hashes; equal sets are one class.
2. Each of 36 trees sorts the classes by the signature, begun at the tree's own four min-hashes.  Neighbours with a common
   prefix of four form a region; inside it pairs with like enough sketches (2 bits of every min-hash) are candidates.  Where
   these are many the region is deepened: the neighbours of longest common prefix, at any depth, are its first
   candidates.  A region that is too crowded for one task is dealt into parts, and every two parts meet in a task.
3. Candidates are confirmed on full shingle sets of whole texts; of a dense region a spanning set of candidates
   comes first, then, in further rounds, the untested candidates between different components.
4. Components of the confirmed links, distributed.

A pair of similarity 0.75 misses all 36 trees with probability (1 - 0.75**4)**36, about 1e-6.
Defined cases: null, empty and blank texts have an empty set, link with nothing and are their own component;
a text of under five words is one shingle; repeated rows share a component; a null doc_id sorts after others
and is kept only if its whole component has none; other columns are left aside; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_table, small
from .components import components
from .textcore import LOWER, blocks, mix, release, shingle_hash, span_hash, text_buffers, word_spans

WIDTH, SIMILAR = 5, 75
TREES, PREFIX = 36, 4
HASHES = TREES * PREFIX
#: Likeness of sketches (of 144 places) from which a pair is a candidate: 4.9 deviations under the mean at 0.75.
LIKE = 94
#: Neighbours on either side of a member in the order of common prefixes.
NEIGHBOURS = 8
#: Classes with one prefix that one task compares all with all; of more, every two parts meet in a task.
HOT = 50_000
NODES = 2_000_000
#: Members of dense regions get a longer sketch, a byte of each of 1,024 min-hashes; likeness 4.5 deviations under 0.75.
LONG, LONG_LIKE = 1024, 707
_LONG_MULT = (np.random.default_rng(71).integers(0, 1 << 31, LONG) * 2 + 1).astype(np.uint32)
_MULT = (np.random.default_rng(20240607).integers(0, 1 << 31, HASHES) * 2 + 1).astype(np.uint32)
_ODD = np.uint64(0x5555555555555555)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text, words lower-cased in A-Z."""
    low = LOWER[raw]
    starts, ends, first = word_spans(low, offsets)
    h, begins = shingle_hash(span_hash(low, starts, ends), first, WIDTH)
    out = []
    for a, b in zip(begins[:-1].tolist(), begins[1:].tolist()):
        x = np.sort(h[a:b])
        out.append(x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x)
    return out


def set_key(s: np.ndarray) -> bytes:
    """128-bit key of a set."""
    m = mix(s)
    with np.errstate(over="ignore"):
        return np.array([m.sum(dtype=np.uint64) + np.uint64(len(s)), np.bitwise_xor.reduce(mix(m))], np.uint64).tobytes()


def signature(s: np.ndarray) -> np.ndarray:
    """The min-hashes of a set."""
    h = (s >> np.uint64(32)).astype(np.uint32)
    out = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    for a in range(0, len(h), 1024):
        np.minimum(out, (_MULT[:, None] * h[None, a : a + 1024]).min(1), out=out)
    return out


def long_sketch(s: np.ndarray) -> np.ndarray:
    """A byte of each of many min-hashes, from the other half of the hashes than `signature`."""
    h = (s & np.uint64(0xFFFFFFFF)).astype(np.uint32)
    out = np.full(LONG, 0xFFFFFFFF, np.uint32)
    for a in range(0, len(h), 256):
        np.minimum(out, (_LONG_MULT[:, None] * h[None, a : a + 256]).min(1), out=out)
    return ((out * np.uint32(0x9E3779B1)) >> np.uint32(24)).astype(np.uint8)


def _long(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        raw, offsets = text_buffers(b.column("text"))
        for lo, hi in blocks(offsets, 400_000):
            sets = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
            yield pa.RecordBatch.from_arrays([b.column("k").slice(lo, hi - lo), pa.array([long_sketch(s).tobytes() for s in sets], pa.binary())], names=["k", "long"])
    release()


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        raw, offsets = text_buffers(b.column(1))
        for lo, hi in blocks(offsets, 400_000):
            sets = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
            cols = [pa.array([len(s) for s in sets], pa.int64()), pa.array([set_key(s) for s in sets], pa.binary()), pa.array([signature(s).tobytes() if len(s) else b"" for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), *cols], names=["doc_id", "n_shingles", "k", "sig"])
    release()


def _labels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each class once a tree: its prefix, its sketch."""
    for b in batches:
        k, sig = b.column("k"), b.column("sig")
        for lo in range(0, len(k), 500):
            s = np.frombuffer(b"".join(sig.slice(lo, 500).to_pylist()), np.uint32).reshape(-1, HASHES)
            n = len(s)
            two = ((s * np.uint32(0x9E3779B1)) >> np.uint32(30)).astype(np.uint64)  # two bits of each
            padded = np.zeros((n, 160), np.uint64)
            padded[:, :HASHES] = two
            sketch = (padded.reshape(n, 5, 32) << (2 * np.arange(32, dtype=np.uint64))).sum(2, dtype=np.uint64)
            wide = s.astype(np.uint64).reshape(n, TREES, PREFIX)
            near = np.tile(np.arange(1, TREES + 1, dtype=np.uint64), (n, 1))
            for j in range(PREFIX):
                near = mix(near * np.uint64(0x9E3779B97F4A7C15) + wide[:, :, j])
            keys = np.repeat(np.array(k.slice(lo, n).to_pylist(), object), TREES)
            marks = np.repeat(np.array([r.tobytes() for r in sketch], object), TREES)
            trees = np.tile(np.arange(TREES, dtype=np.int32), n)
            yield pa.RecordBatch.from_arrays([pa.array(near.ravel().view(np.int64)), pa.array(trees), pa.array(keys, pa.binary()), pa.array(marks, pa.binary())], names=["near", "tree", "k", "sketch"])


def agreement(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Equal places of two sketches (rows of five words)."""
    x = a ^ b
    return HASHES - np.bitwise_count((x | (x >> np.uint64(1))) & _ODD).sum(-1)


def prefix_order(marks: np.ndarray, tree: int) -> np.ndarray:
    """Order of a region's members by the rest of the tree's label: the signature from the tree's own places on, around
    to them again.  Neighbours in it have the longest common prefixes, however deep."""
    label = np.zeros((len(marks), 40), np.uint8)
    label[:, :TREES] = np.roll(np.ascontiguousarray(marks).view(np.uint8).reshape(-1, 40)[:, :TREES], -tree, axis=1)
    return np.lexsort(label.view(">u8").T[::-1])


def _dense(marks: np.ndarray, tree: int) -> tuple[list[tuple[int, int]], np.ndarray | None]:
    """Candidates of one region.  If the like pairs are few, all.  Else the region is deepened: each member's likest among
    its neighbours of longest common prefix, and where none of these is like enough its likest of all; with the members
    that have like ones (a dense region, to be looked at again)."""
    m, every, best = len(marks), [], {}
    order = prefix_order(marks, tree)
    near = np.zeros(m, np.int64)
    partner = np.full(m, -1)
    for d in range(1, min(m, NEIGHBOURS + 1)):
        like = agreement(marks[order[d:]], marks[order[:-d]])
        for one, other in ((order[d:], order[:-d]), (order[:-d], order[d:])):
            more = like > np.maximum(near[one], LIKE - 1)
            near[one[more]], partner[one[more]] = like[more], other[more]
    total, touched = 0, partner >= 0
    for i in range(1, m):
        like = agreement(marks[i], marks[:i])
        at = np.flatnonzero(like >= LIKE)
        if len(at):
            touched[i] = touched[at] = True
            total += len(at)
            if partner[i] < 0:
                best[i] = int(at[np.argmax(like[at])])
            if total <= 8 * m:
                every += [(int(j), i) for j in at]
    if total <= 8 * m:
        return every, None
    return [*((int(partner[i]), int(i)) for i in np.flatnonzero(partner >= 0)), *((j, i) for i, j in best.items())], np.flatnonzero(touched)


def _regions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Candidate pairs (a, b) of the sorted labels, and dense regions (members, sketches) for later rounds."""
    names = ["a", "b", "members", "sketches"]
    left: list[tuple] = []

    def out(pairs: list[tuple[bytes, bytes]], blocks_: list[tuple[bytes, bytes]]) -> pa.RecordBatch:
        a = [min(p) for p in pairs] + [None] * len(blocks_)
        b = [max(p) for p in pairs] + [None] * len(blocks_)
        none = [None] * len(pairs)
        return pa.RecordBatch.from_arrays([pa.array(x, pa.binary()) for x in (a, b, none + [x[0] for x in blocks_], none + [x[1] for x in blocks_])], names=names)

    def work(route: np.ndarray, trees: np.ndarray, keys: np.ndarray, marks: np.ndarray) -> pa.RecordBatch:
        pairs: list[tuple[bytes, bytes]] = []
        dense: list[tuple[bytes, bytes]] = []
        n = len(route)
        start = np.flatnonzero(np.concatenate([[True], route[1:] != route[:-1]]))
        size = np.diff(np.append(start, n))
        few = np.repeat(size <= 8, size)
        for d in range(1, 8):
            at = np.flatnonzero((route[d:] == route[:-d]) & few[:-d]) if n > d else np.zeros(0, int)
            at = at[agreement(marks[at], marks[at + d]) >= LIKE]
            pairs += [(keys[i], keys[i + d]) for i in at.tolist()]
        for s, z in zip(start[size > 8].tolist(), size[size > 8].tolist()):
            found, members = _dense(marks[s : s + z], int(trees[s]))
            pairs += [(keys[s + i], keys[s + j]) for i, j in found]
            if members is not None:
                dense.append((b"".join(keys[s + members]), marks[s + members].tobytes()))
        return out(pairs, dense)

    for b in batches:
        route = b.column("route").to_numpy(zero_copy_only=False)
        trees = b.column("tree").to_numpy(zero_copy_only=False)
        keys = np.array(b.column("k").to_pylist(), object)
        marks = np.frombuffer(b"".join(b.column("sketch").to_pylist()), np.uint64).reshape(-1, 5)
        if not len(route):
            continue
        # a region is held whole until its last row has come
        other = np.flatnonzero(route != route[-1])
        cut = int(other[-1]) + 1 if len(other) else 0
        if left and (cut or route[0] != left[0][0][0]):
            yield work(*(np.concatenate(x) for x in zip(*left, (route[:cut], trees[:cut], keys[:cut], marks[:cut]))))
            left = []
        elif cut:
            yield work(route[:cut], trees[:cut], keys[:cut], marks[:cut])
        left.append((route[cut:], trees[cut:], keys[cut:], marks[cut:]))
    if left:
        yield work(*(np.concatenate(x) for x in zip(*left)))
    left.clear()
    release()


def _again(limit: int):
    """Cross-component candidates of a dense region, `limit` a member and other component (0: all)."""

    def pairs(pdf: pd.DataFrame) -> pd.DataFrame:
        marks = np.frombuffer(b"".join(pdf["sketch"]), np.uint64).reshape(-1, 5)
        long = np.frombuffer(b"".join(pdf["long"]), np.uint8).reshape(-1, LONG)
        here, others = int(pdf["region"].iloc[0]), pdf["regions"].map(set).tolist()
        root = pd.factorize(pdf["root"].map(bytes))[0]
        k = pdf["k"].map(bytes).tolist()
        got = []
        if len(np.unique(root)) > 1:
            for i in range(1, len(k)):
                like = agreement(marks[i], marks[:i])
                at = np.flatnonzero((like >= LIKE) & (root[:i] != root[i]))
                like = (long[at] == long[i]).sum(1)
                at, like = at[like >= LONG_LIKE], like[like >= LONG_LIKE]
                # a pair belongs to the least region that both are in
                own = np.array([min(others[i] & others[j]) == here for j in at.tolist()], bool)
                at = at[own][np.argsort(-like[own], kind="stable")]
                if limit and len(at):
                    other = root[at]
                    place = pd.Series(other).groupby(other).cumcount().to_numpy()
                    at = at[place < limit]
                got += [(min(k[i], k[j]), max(k[i], k[j])) for j in at.tolist()]
        return pd.DataFrame(got, columns=["a", "b"])

    return pairs


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kept: dict[bytes, np.ndarray] = {}
    for b in batches:
        ok = []
        for a, z, ta, tz in zip(*(b.column(c).to_pylist() for c in ("a", "b", "text_a", "text_b"))):
            if len(kept) > 200:
                kept.clear()
            for key, text in ((a, ta), (z, tz)):
                if key not in kept:
                    raw = np.frombuffer(text.encode(), np.uint8)
                    kept[key] = shingle_sets(raw, np.array([0, len(raw)]))[0]
            x, y = kept[a], kept[z]
            both = len(np.intersect1d(x, y, assume_unique=True))
            ok.append(100 * both >= SIMILAR * (len(x) + len(y) - both))
        yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array(ok)], names=["a", "b", "ok"])
    release()


def _texts_of(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(k, text) of the classes `nodes` (k, min_doc), read from the documents again and checked by key."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, offsets = text_buffers(b.column("text"))
            for lo, hi in blocks(offsets, 400_000):
                sets = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                part = b.slice(lo, hi - lo)
                own = pa.array([set_key(s) == k for s, k in zip(sets, part.column("k").to_pylist())], pa.bool_())
                yield pa.RecordBatch.from_arrays([part.column("k"), part.column("text")], names=["k", "text"]).filter(own)
        release()

    on = F.col("doc_id").eqNullSafe(F.col("min_doc"))
    found = docs.select("doc_id", "text").join(small(nodes, NODES), on).select("k", "text").mapInArrow(keyed, "k binary, text string")
    return found.groupBy("k").agg(F.min("text").alias("text"))


def candidate_regions(classes: DataFrame, hot: int = HOT) -> DataFrame:
    """Candidate pairs and dense regions of all trees."""
    labels = lambda c: c.select("k", "sig").mapInArrow(_labels, "near long, tree int, k binary, sketch binary")
    # prefixes shared by very many classes, judged on the classes whose key falls in one 64th: only where rows go depends on it,
    # since every two of a prefix's parts meet in a task, which then compares about `hot` classes all with all
    sample = labels(classes.where(F.pmod(F.xxhash64("k"), F.lit(64)) == 0)).groupBy("near").agg(F.count(F.lit(1)).alias("n"))
    crowded = keep_table(sample.where(F.col("n") * 64 > hot).select("near", F.ceil(F.col("n") * 128 / hot).cast("int").alias("ways")), "crowded")
    spread = labels(classes).join(small(crowded, NODES), "near", "left")
    way = F.pmod(F.xxhash64("k"), F.col("ways"))
    others = F.filter(F.sequence(F.lit(0).cast("long"), F.col("ways") - F.lit(1).cast("long")), lambda w: w != way)
    routes = F.when(F.col("ways").isNull(), F.array("near")).otherwise(F.transform(others, lambda w: F.xxhash64("near", F.least(way, w), F.greatest(way, w))))
    rows = spread.select(F.explode(routes).alias("route"), "tree", "k", "sketch").repartition("route").sortWithinPartitions("route", "k")
    return rows.mapInArrow(_regions, "a binary, b binary, members binary, sketches binary")


def near_duplicates(docs: DataFrame, hot: int = HOT, rounds: int = 3) -> DataFrame:
    """Per row of `docs` (doc_id, text): doc_id, n_shingles, component_id, kept."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = keep_table(docs.mapInArrow(_describe, "doc_id long, n_shingles long, k binary, sig binary"), "signatures")
    classes = keep_table(rows.where("n_shingles > 0").groupBy("k").agg(F.min("doc_id").alias("min_doc"), F.first("sig").alias("sig")), "classes")
    found = keep_table(candidate_regions(classes, hot), "regions")
    names = classes.select("k", "min_doc")
    fresh = keep_table(found.where("a is not null and a <> b").select("a", "b").distinct(), "pairs")
    dense = found.where("members is not null").distinct()
    members = keep_table(dense.select(F.xxhash64("members").alias("region"), F.explode(F.sequence(F.lit(0), (F.length("members") / 16 - 1).cast("int"))).alias("i"), "members", "sketches").select(
        "region", F.expr("substring(members, 16 * i + 1, 16)").alias("k"), F.expr("substring(sketches, 40 * i + 1, 40)").alias("sketch")), "dense")
    any_dense = not members.isEmpty()
    if any_dense:
        crowd = keep_table(members.select("k").distinct().join(names, "k"), "crowd")
        longer = keep_table(_texts_of(docs, crowd).mapInArrow(_long, "k binary, long binary"), "long_sketches")
        lists = members.groupBy("k").agg(F.collect_set("region").alias("regions"))
        members = keep_table(members.join(longer, "k").join(lists, "k"), "dense")
    tested: DataFrame | None = None
    roots = None
    for turn in range(rounds):
        if fresh.isEmpty():
            break
        nodes = keep_table(fresh.select(F.explode(F.array("a", "b")).alias("k")).distinct().join(names, "k"), "nodes")
        texts = keep_table(_texts_of(docs, nodes), "texts")
        with_a = fresh.join(texts.select(F.col("k").alias("a"), F.col("text").alias("text_a")), "a")
        with_b = with_a.join(texts.select(F.col("k").alias("b"), F.col("text").alias("text_b")), "b")
        done = keep_table(with_b.select("a", "b", "text_a", "text_b").mapInArrow(_confirm, "a binary, b binary, ok boolean"), "tested")
        tested = done if tested is None else tested.unionByName(done)
        if roots is None or not done.where("ok").isEmpty():
            roots = keep_table(components(tested.where("ok").select(F.col("a").alias("u"), F.col("b").alias("v"))), "roots")
        if not any_dense or turn == rounds - 1:
            break
        placed = members.join(roots.withColumnRenamed("node", "k"), "k", "left").withColumn("root", F.coalesce("root", "k"))
        limit = 8 if turn == 0 else 0
        more = placed.groupBy("region").applyInPandas(_again(limit), "a binary, b binary").distinct()
        fresh = keep_table(more.join(tested, ["a", "b"], "left_anti"), "pairs")
    if roots is None:
        of = names.select("k", F.col("min_doc").alias("component_id"))
    else:
        least = roots.join(names.withColumnRenamed("k", "node"), "node")
        heads = least.groupBy("root").agg(F.min("min_doc").alias("head"))
        heads = least.select("node", "root").join(heads, "root").select(F.col("node").alias("k"), "head")
        of = names.join(heads, "k", "left").select("k", F.coalesce("head", "min_doc").alias("component_id"))
    out = rows.select("doc_id", "n_shingles", "k").join(keep_table(of, "component_of"), "k", "left")
    own = F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("component_id"))
    return out.select("doc_id", "n_shingles", own.alias("component_id"), F.col("doc_id").eqNullSafe(own).alias("kept"))


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that stay, one a component, with all their columns (rows equal in id and text stay together).

    Ids may be null or stand for several texts, so a row is known by a hash of its id and text; of a component
    the row of the least id stays (nulls last), the least hash among rows of one id."""
    rows = docs.withColumn("__key", F.xxhash64("doc_id", "text"))
    order = rows.groupBy("__key").agg(F.min(F.col("doc_id").cast("long")).alias("__id"))
    verdict = near_duplicates(rows.select(F.col("__key").alias("doc_id"), "text"))
    told = keep_table(verdict.where("n_shingles > 0").select(F.col("doc_id").alias("__key"), "component_id").distinct().join(order, "__key"), "verdict")
    best = told.groupBy("component_id").agg(F.min(F.struct(F.col("__id").isNull().alias("none"), "__id", "__key")).alias("best"))
    gone = keep_table(told.join(best, "component_id").where(F.col("__key") != F.col("best.__key")).select(F.col("__key").alias("__gone")), "near_copies")
    return rows.join(small(gone, NODES), F.col("__key") == F.col("__gone"), "left_anti").drop("__key")
