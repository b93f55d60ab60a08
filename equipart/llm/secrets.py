"""Secret scans with corpus-wide ownership frequency, in DataFrame functions only.

Patterns give candidate spans; each candidate's hash is counted over the corpus by distinct repositories and
owners (distinct pairs first, so a value copied everywhere collapses before it is counted).  A value held by
many owners is a widely copied example; one held by few is owner-specific and looks live.  Structured kinds
(base ones, vendor keys, PEM heads, JWT, credentials in URLs) are always reported, each with its verdict; a
generic token of mixed letters and digits is reported only if it is owner-specific.

Here a document's `source` is its owner and (source, lang) its repository; both are parameters.
Defined cases: a null text is empty; a null owner counts as one owner; repeated rows are reported each and count once
for their owner; other columns are left aside; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import keep_table

# The base patterns, with the least length of the group that holds the value.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
BASE = (("assign", ASSIGN, 2, 8), ("access", ACCESS, 0, 16), ("hex", HEX, 0, 32))
#: Kinds of the method's own: name, pattern, group of the value, least length of the value.
ADDED = (
    ("vendor", r"(?:gh[pousr]_|github_pat_|glpat-|xox[abprs]-|sk_live_|rk_live_|AIza|SG\.)[A-Za-z0-9_.-]+", 0, 20),
    ("pem", r"-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----", 0, 20),
    ("jwt", r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 30),
    ("url", r"(?<=://)[^\x00-\x20/@:]{1,100}:[^\x00-\x20/@:]{4,200}@", 0, 6),
    ("generic", r"[A-Za-z0-9_-]+", 0, 24),
)
COPIED_OWNERS = 4
_SPAN = "array<struct<start:int,rank:int,kind:string,end:int,value:string>>"


def _found(kind: str, rank: int, pattern: str, group: int, least: int) -> Column:
    """Spans of all matches; places come from the lengths of the gaps (split) and of the matches."""
    gaps = F.split("__t", pattern, -1)
    whole = F.regexp_extract_all("__t", F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all("__t", F.lit(pattern), F.lit(group)) if group else whole
    rows = F.arrays_zip(gaps.alias("gap"), whole.alias("m"), value.alias("v"))
    empty = F.struct(F.lit(0).alias("at"), F.array().cast(_SPAN).alias("out"))

    def step(acc, x):
        a = acc["at"] + F.length(x["gap"])
        e = a + F.coalesce(F.length(x["m"]), F.lit(0))
        one = F.struct(a.alias("start"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), e.alias("end"), x["v"].alias("value"))
        return F.struct(e.alias("at"), F.when(F.length(x["v"]) >= least, F.concat(acc["out"], F.array(one))).otherwise(acc["out"]).alias("out"))

    every = F.aggregate(rows, empty, step, lambda acc: acc["out"])
    # most texts have none: one cheap search decides
    first = pattern if group else f"(?:{pattern})" if least < 24 or kind not in ("hex", "generic") else f"{pattern[:-1]}{{{least},}}"
    return F.when(F.col("__t").rlike(first), every).otherwise(F.array().cast(_SPAN))


def candidates(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id and `cands`, all spans of all kinds in order of start, then kind as listed."""
    rows = docs.select("doc_id", *keep, F.coalesce(F.col("text"), F.lit("")).alias("__t"))
    lists = [_found(k, i, *rest) for i, (k, *rest) in enumerate((*BASE, *ADDED))]
    mixed = lambda s: (s["kind"] != "generic") | s["value"].rlike("[0-9]") & s["value"].rlike("[A-Z]") & s["value"].rlike("[a-z]")
    out = rows.select("doc_id", *keep, *[x.alias(f"__{i}") for i, x in enumerate(lists)])
    return out.select("doc_id", *keep, F.sort_array(F.filter(F.concat(*[f"__{i}" for i in range(len(lists))]), mixed)).alias("cands"))


def ownership(found: DataFrame, owner: Column, repository: Column) -> DataFrame:
    """Per candidate value hash: distinct repositories and owners over the corpus."""
    one = found.select(F.explode("cands").alias("c"), owner.alias("owner"), repository.alias("repo")).select(F.xxhash64("c.value").alias("h"), F.xxhash64("owner").alias("o"), F.xxhash64("repo").alias("r")).distinct()
    per = one.groupBy("h", "o").agg(F.count(F.lit(1)).alias("repos"))
    return per.groupBy("h").agg(F.count(F.lit(1)).alias("owners"), F.sum("repos").alias("repositories"))


def scan_secrets(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("source", "lang"), copied: int = COPIED_OWNERS) -> DataFrame:
    """Per row of `docs` (doc_id, text and the owner's columns): doc_id and `found`, spans with kind, start, end, value, owners, repositories, live."""
    columns = tuple(dict.fromkeys((owner, *repository)))
    hits = keep_table(candidates(docs.select("doc_id", "text", *columns), columns).withColumn("rid", F.monotonically_increasing_id()), "secret_spans")
    some = hits.where(F.size("cands") > 0)
    known = ownership(some, F.col(owner), F.struct(*repository))
    each = some.select("rid", F.explode("cands").alias("c")).withColumn("h", F.xxhash64("c.value")).join(known, "h")
    live = F.col("owners") < copied
    told = each.where((F.col("c.kind") != "generic") | live).select("rid", F.struct("c.start", "c.rank", "c.kind", "c.end", "c.value", "owners", "repositories", live.alias("live")).alias("f"))
    per = told.groupBy("rid").agg(F.sort_array(F.collect_list("f")).alias("found"))
    joined = hits.select("rid", "doc_id").join(per, "rid", "left")
    kind = "array<struct<start:int,rank:int,kind:string,end:int,value:string,owners:bigint,repositories:bigint,live:boolean>>"
    return joined.select("doc_id", F.coalesce("found", F.array().cast(kind)).alias("found"))


def digest(scan: DataFrame) -> DataFrame:
    """The counts and span strings of a scan."""
    base = F.filter("found", lambda x: x["rank"] < len(BASE))
    text = lambda spans: F.concat_ws(",", F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])))
    count = lambda test: F.size(F.filter("found", test)).cast("long")
    ranked = lambda i: count(lambda x: x["rank"] == i)
    return scan.select(
        "doc_id",
        *[ranked(i).alias(f"n_{k}") for i, (k, *_) in enumerate(BASE)],
        F.sha2(text(base), 256).alias("base_sha256"),
        text(F.col("found")).alias("spans"),
        count(lambda x: x["live"]).alias("n_live"),
        count(lambda x: ~x["live"]).alias("n_copied"),
    )


def redact(docs: DataFrame, scan: DataFrame, mask: str = "[secret]") -> DataFrame:
    """Texts of `docs` with the values of live spans replaced (doc_id must be unique)."""
    values = scan.select("doc_id", F.transform(F.filter("found", lambda x: x["live"]), lambda x: x["value"]).alias("__v")).where(F.size("__v") > 0)
    swap = F.aggregate("__v", F.col("text"), lambda t, v: F.replace(t, v, F.lit(mask)))
    return docs.join(values, "doc_id", "left").withColumn("text", F.when(F.col("__v").isNotNull(), swap).otherwise(F.col("text"))).drop("__v")
