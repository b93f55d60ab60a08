"""Mixing sources to target weights by Sainte-Laguë apportionment of equal-token blocks.

Each source's documents are laid in a seeded order on a line of words, cut into blocks.  Every shard of
the mix gets an equal house of block seats; a source's seats in the first j shards are its quota of the
divisor method for j houses (which never takes a seat back as the house grows, so a shard's quotas are
differences and are integers that sum to the shard).  A source's seats are filled by whole passes over its
blocks and one seeded, evenly spread part of a pass, and dealt to the shards in that order, each its quota.

Defined cases: null or empty texts have size 0 and take 0; a null source is a source of its own, last in
order; a source of size 0 has target 0; repeated rows are separate rows; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import keep_table, small, word_count

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2.0
BLOCK_WORDS = 32
SHARDS = 16
BUCKET_ROWS = 1_000
#: Rows of copies that are sent to every task; more are joined by a shuffle of the texts.
NODES = 2_000_000


def source_targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """From (source, source_size): place in code-point order, weight, target.

    The capped shares are min(most * size, level * weight); the level is found at the breakpoints
    most * size / weight, by running sums in that order.  One row a source.
    """
    order = W.orderBy(F.col("source").asc_nulls_last())
    cycle = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.col("place") - 1) % len(weights) + 1).cast("int"))
    named = sizes.withColumn("place", F.row_number().over(order)).withColumn("weight", cycle).withColumn("cap", F.col("source_size") * F.lit(most))
    rank = W.orderBy(F.col("cap") / F.col("weight"), "place")
    upto, every = rank.rowsBetween(W.unboundedPreceding, W.currentRow), W.partitionBy()
    run = (
        named.withColumn("total", F.sum("source_size").over(every) * F.lit(share))
        .withColumn("caps_before", F.coalesce(F.sum("cap").over(rank.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("weights_left", F.sum("weight").over(every) - F.sum("weight").over(upto) + F.col("weight"))
    )
    # a source is full when, those before it being full, the level would pass its breakpoint
    level = (F.col("total") - F.col("caps_before")) / F.col("weights_left")
    open_ = F.when(level * F.col("weight") <= F.col("cap"), level)
    found = F.first(open_, ignorenulls=True).over(rank.rowsBetween(W.unboundedPreceding, W.unboundedFollowing))
    return run.withColumn("level", found).select(
        "source", "source_size", "place", "weight", F.least("cap", F.coalesce(F.col("level") * F.col("weight"), F.col("cap"))).alias("target")
    )


def apportion(targets: DataFrame, block_words: int, shards: int) -> DataFrame:
    """Sainte-Laguë seats of each source in each shard: (source, source_size, target, blocks, quotas, seats).

    For a house of n seats every source starts at its rounded share; the surplus or want (at most half a
    seat a source) is settled by the lowest or highest quotients target / (2 seats + 1).  The quotients that
    can matter are few: beyond its share of (want + sources) seats a source cannot be served.
    """
    every = W.partitionBy()
    base = (
        targets.withColumn("sum_t", F.sum("target").over(every))
        .withColumn("sources", F.count(F.lit(1)).over(every))
        .withColumn("house", F.round(F.col("sum_t") / block_words).cast("long"))
        .withColumn("blocks", F.ceil(F.col("source_size") / F.lit(block_words)).cast("long"))
    )
    houses = base.withColumn("shard", F.explode(F.sequence(F.lit(1), F.lit(shards)))).withColumn("seats_in", (F.col("house") * F.col("shard") / shards).cast("long"))
    share = F.when(F.col("sum_t") > 0, F.col("target") / F.col("sum_t")).otherwise(F.lit(0.0))
    start = houses.withColumn("share", share).withColumn("q0", F.floor(F.col("share") * F.col("seats_in") + 0.5).cast("long"))
    want = start.withColumn("want", F.col("seats_in") - F.sum("q0").over(W.partitionBy("shard")))
    few = (F.ceil((F.abs("want") + F.col("sources")) * F.col("share")) + 1).cast("long")
    steps = want.withColumn("step", F.explode(F.when((F.col("want") == 0) | (F.col("target") <= 0), F.array(F.lit(0).cast("long"))).otherwise(F.sequence(F.lit(0).cast("long"), few))))
    adds = F.col("want") > 0
    seat = F.when(adds, F.col("q0") + F.col("step") - 1).otherwise(F.col("q0") - F.col("step"))  # the seat that is won or lost
    quotient = F.col("target") / (2 * seat + 1)
    best = W.partitionBy("shard").orderBy(F.when(F.col("step") == 0, 2).when(seat < 0, 1).otherwise(0), F.when(adds, -quotient).otherwise(quotient), F.when(adds, F.col("place")).otherwise(-F.col("place")))
    won = (F.col("step") > 0) & (seat >= 0) & (F.row_number().over(best) <= F.abs("want"))
    per = steps.withColumn("moved", F.when(won, F.signum("want").cast("long")).otherwise(F.lit(0).cast("long")))
    seats = per.groupBy("source", "source_size", "target", "blocks", "shard").agg((F.first("q0") + F.sum("moved")).alias("upto"))
    quotas = seats.groupBy("source", "source_size", "target", "blocks").agg(F.sort_array(F.collect_list(F.struct("shard", "upto"))).alias("s"))
    upto = F.transform("s", lambda x: x["upto"])
    return quotas.select(
        "source", "source_size", "target", "blocks",
        F.zip_with(upto, F.slice(F.concat(F.array(F.lit(0).cast("long")), upto), 1, shards), lambda a, b: a - b).alias("quotas"),
        F.least(F.element_at(upto, -1), 2 * F.col("blocks")).alias("seats"),
    )


def mix_sources(docs: DataFrame, seed: int = 17, block_words: int = BLOCK_WORDS, shards: int = SHARDS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """Per row of `docs` (doc_id, text, source): doc_id, source, size, source_size, target, taken, shards.

    `taken` counts the words of the chosen blocks that fall on the document (at most twice its size), and `shards`
    (shard, words) says to which shards of the mix they go: each shard takes its quota of the source's blocks.
    """
    hashed = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), F.xxhash64(F.lit(seed), "doc_id", "text").alias("h"))
    rows = keep_table(hashed, "mix_sizes")
    buckets = max(1, -(-rows.count() // bucket_rows))
    # a source of any size is spread over buckets of the seeded order; bucket sums give each bucket's place on the line
    spread = rows.withColumn("bucket", F.pmod(F.shiftright("h", 40), F.lit(buckets)))
    sums = keep_table(spread.groupBy("source", "bucket").agg(F.sum("size").alias("words")), "mix_buckets")
    totals = sums.groupBy("source").agg(F.sum("words").alias("source_size"))
    quotas = apportion(source_targets(totals), block_words, shards)
    before = F.coalesce(F.sum("words").over(W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    placed = sums.withColumn("before", before).withColumnRenamed("source", "s2")
    placed = placed.join(quotas, F.col("s2").eqNullSafe(F.col("source"))).drop("source").withColumnRenamed("bucket", "b2")
    on = W.partitionBy("source", "bucket").orderBy("h", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    laid = spread.withColumn("inner", F.coalesce(F.sum("size").over(on), F.lit(0)))
    full = laid.join(placed, F.col("source").eqNullSafe(F.col("s2")) & (F.col("bucket") == F.col("b2")))
    start = F.col("before") + F.col("inner")
    done = full.withColumn("a", start).withColumn("e", start + F.col("size"))
    done = done.withColumn("passes", F.when(F.col("blocks") > 0, F.floor(F.col("seats") / F.col("blocks"))).otherwise(0).cast("long"))
    done = done.withColumn("rest", (F.col("seats") - F.col("passes") * F.col("blocks")).cast("decimal(38,0)"))
    done = done.withColumn("phase", F.pmod(F.xxhash64(F.lit(seed), "source"), F.greatest("blocks", F.lit(1))).cast("decimal(38,0)"))

    def before_it(j):
        """How many of the `rest` evenly spread blocks come before block j: an exact count by a telescoping floor."""
        return F.floor((j.cast("decimal(38,0)") * F.col("rest") + F.col("phase")) / F.col("blocks").cast("decimal(38,0)")).cast("long")

    def chosen(j):
        return F.when(before_it(j + 1) > before_it(j), 1).otherwise(0).cast("long")

    def overlap(j):
        return F.least(F.col("e"), (j + 1) * block_words) - F.greatest(F.col("a"), j * block_words)

    one, last = F.floor(F.col("a") / block_words).cast("long"), F.floor((F.col("e") - 1) / block_words).cast("long")
    # the source's seats in order: whole passes over its blocks, then the chosen ones; each shard takes its quota of them in turn
    shard_of = lambda seat: F.aggregate("quotas", F.struct(F.lit(0).alias("t"), F.lit(0).cast("long").alias("upto")), lambda a, q: F.struct((a["t"] + F.when(a["upto"] + q <= seat, 1).otherwise(0)).alias("t"), (a["upto"] + q).alias("upto")), lambda a: a["t"])
    one_pass = lambda p: F.transform(F.sequence(one, last), lambda j: F.struct(shard_of(p * F.col("blocks") + j).alias("shard"), overlap(j).alias("words")))
    whole = F.when(F.col("passes") > 0, F.flatten(F.transform(F.sequence(F.lit(0).cast("long"), F.col("passes") - 1), one_pass))).otherwise(F.array())
    rest = F.when(F.col("rest") > 0, F.transform(F.filter(F.sequence(one, last), lambda j: chosen(j) == 1), lambda j: F.struct(shard_of(F.col("passes") * F.col("blocks") + before_it(j)).alias("shard"), overlap(j).alias("words")))).otherwise(F.array())
    kind = "array<struct<shard:int,words:bigint>>"
    seats = F.when(F.col("size") > 0, F.concat(whole.cast(kind), rest.cast(kind))).otherwise(F.array().cast(kind))
    told = done.withColumn("seats_of", seats)
    words = lambda some: F.aggregate(some, F.lit(0).cast("long"), lambda acc, x: acc + x["words"])
    shares = F.transform(F.array_sort(F.array_distinct(F.transform("seats_of", lambda x: x["shard"]))), lambda t: F.struct(t.alias("shard"), words(F.filter("seats_of", lambda x: x["shard"] == t)).alias("words")))
    return told.select("doc_id", "source", "size", "source_size", "target", words(F.col("seats_of")).alias("taken"), shares.alias("shards"))


def mixed_documents(docs: DataFrame, seed: int = 17, **options) -> DataFrame:
    """Rows of `docs` as often as the mix takes them, in whole copies; every column stays.

    taken / size is rounded up or down by a seeded draw whose mean is that ratio, so the words of a source
    keep their sum; documents without words stay once.
    """
    key = F.xxhash64("doc_id", "text", "source")
    rows = docs.withColumn("__key", key)
    took = mix_sources(docs.select(key.alias("doc_id"), "text", "source"), seed=seed, **options)
    draw = F.pmod(F.xxhash64(F.lit(seed + 1), "doc_id"), F.lit(1 << 20)) / float(1 << 20)
    # rows equal in id, text and source share one draw over what they take together, and then the copies among them
    every = took.groupBy(F.col("doc_id").alias("__key")).agg(F.count(F.lit(1)).alias("__rows"), F.sum("size").alias("__size"), F.sum("taken").alias("__taken"), F.min("doc_id").alias("doc_id"))
    times = F.when(F.col("__size") > 0, F.floor(F.col("__taken") * F.col("__rows") / F.col("__size") + draw)).otherwise(F.col("__rows")).cast("int")
    copies = keep_table(every.select("__key", "__rows", times.alias("__copies")), "mix_copies")
    # texts stay where they are while the numbers of copies fit in every task
    lone = rows.join(small(copies.where("__rows = 1 and __copies > 0").select("__key", "__copies"), NODES), "__key")
    again = lone.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*[F.col(f"`{c}`") for c in docs.columns])
    several = copies.where("__rows > 1")
    if several.isEmpty():
        return again
    place = F.row_number().over(W.partitionBy("__key").orderBy(F.xxhash64(*[F.col(f"`{c}`") for c in docs.columns])))
    shared = rows.join(several, "__key").withColumn("__place", place)
    own = (F.floor(F.col("__copies") / F.col("__rows")) + F.when(F.col("__place") <= F.col("__copies") % F.col("__rows"), 1).otherwise(0)).cast("int")
    shared = shared.withColumn("__own", own).where("__own > 0").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__own"))))
    return again.unionByName(shared.select(*[F.col(f"`{c}`") for c in docs.columns]))
