"""Quality rules: base counts and robust multivariate outliers per language and source, in DataFrame functions only.

Base counts decide first.  Then each (lang, source) group gets a minimum-covariance-determinant estimate of
transformed statistics.  From three starts (median with MAD, median with the covariance of spatial signs, plain mean and
covariance) concentration steps re-estimate mean and covariance on the three quarters of rows nearest so far, each
until its determinant falls no more; the start that ends at the least determinant gives the estimate.  A row whose squared Mahalanobis distance (rescaled so that the
group's median is the chi-square median) passes `cutoff` is rejected.  A group of under `least` rows uses its
language's estimate, a language of under `least` rows the estimate of all rows.

Defined cases: a null or empty text has zero words, fails the base rule and goes; a null lang or source is a
group of its own; ties at the concentration bound all count; repeated rows are rows; other columns are left
aside; an empty table gives no rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, drop_table, keep_table, small

CUTOFF = 120.0
KEEP_SHARE = 0.75
STARTS = 3
#: A start is settled when a step lowers the log determinant by less.
SETTLED = 1e-3
#: Steps after which an unsettled start is an error; a settled one takes some ten.
STEPS = 100
LEAST_ROWS = 100
DIMS = 5
#: Median of a chi-square variable of 5 degrees of freedom.
CHI_MEDIAN = 4.3515
#: Variance under which a statistic is never taken to vary; several are zero in most texts.
FLOOR = (0.004, 0.025, 0.012, 0.012, 0.002)
GROUP_ROWS = 200_000
#: Rejected rows up to which they are broadcast (8 bytes each).
GONE_ROWS = 4_000_000


def base_statistics(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, the base counts and what the statistics need, with the columns named in `keep`."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", *keep, text.alias("__t"))
    hashed = rows.select(
        "doc_id", *keep, "__t",
        F.transform(F.array_remove(F.split("__t", SPACE), ""), lambda w: F.xxhash64(w)).alias("__h"),
        F.transform(F.filter(F.split("__t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda x: F.xxhash64(x)).alias("__lines"),
    )
    counted = hashed.select(
        "doc_id", *keep,
        F.size("__h").cast("long").alias("n_words"),
        F.length(F.regexp_replace("__t", SPACE, "")).cast("long").alias("word_chars"),
        (F.length("__t") - F.length(F.regexp_replace("__t", r"[#*$%&|<>]", ""))).cast("long").alias("n_symbols"),
        (F.length("__t") - F.length(F.regexp_replace("__t", r"[A-Z]+", ""))).cast("long").alias("n_upper"),
        F.size("__lines").cast("long").alias("n_lines"),
        (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long").alias("n_dup_lines"),
        "__h",
        F.when(F.size("__h") >= 3, F.transform(F.sequence(F.lit(0), F.size("__h") - 3), lambda i: F.xxhash64(F.get("__h", i), F.get("__h", i + 1), F.get("__h", i + 2))))
        .otherwise(F.array().cast("array<bigint>")).alias("__w"),
    ).drop("__h")
    # windows in order of hash: equal ones are neighbours
    ordered = counted.withColumn("__s", F.when(F.size(F.array_distinct("__w")) < F.size("__w"), F.sort_array(F.transform("__w", lambda w, i: F.struct(w.alias("w"), i.alias("i"))))))
    same = lambda x, y: F.coalesce(x["w"] == y["w"], F.lit(False))
    found = F.filter("__s", lambda x, i: same(x, F.get("__s", i + 1)) | same(x, F.get("__s", i - 1)))
    starts = F.sort_array(F.transform(found, lambda x: x["i"]))
    zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    covered = F.aggregate(starts, zero, lambda a, p: F.struct((a["n"] + p + 3 - F.greatest(a["end"], p)).alias("n"), (p + 3).alias("end")), lambda a: a["n"])
    done = ordered.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("__w", "__s")
    return done.withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def transformed() -> list[Column]:
    """The statistics of a row, on scales where clean rows are about normal."""
    n, c = F.greatest("n_words", F.lit(1)), F.greatest("word_chars", F.lit(1))
    return [
        F.log(F.greatest(F.col("word_chars") / n, F.lit(0.5))),
        F.log1p(F.lit(100.0) * F.col("n_symbols") / c),
        F.sqrt(F.col("n_repeat_words") / n),
        F.sqrt(F.col("n_dup_lines") / F.greatest("n_lines", F.lit(1))),
        F.sqrt(F.col("n_upper") / c),
    ]


_PAIRS = [(i, j) for i in range(DIMS) for j in range(i + 1)]
_FIT = [*[f"m{i}" for i in range(DIMS)], *[f"l{i}{j}" for i, j in _PAIRS], "logdet"]


def _fitted(rows: DataFrame, cov: dict[tuple[int, int], Column], *keys: str) -> DataFrame:
    """`rows` (keys, m*) with the lower Cholesky factor of `cov`, each column from those before it, and log determinant."""
    for i, j in _PAIRS:
        rest = reduce(lambda a, k: a - F.col(f"l{i}{k}") * F.col(f"l{j}{k}"), range(j), cov[i, j])
        rows = rows.withColumn(f"l{i}{j}", F.sqrt(F.greatest(rest, F.lit(FLOOR[i]))) if i == j else rest / F.col(f"l{j}{j}"))
    logdet = reduce(lambda a, i: a + 2 * F.log(F.col(f"l{i}{i}")), range(DIMS), F.lit(0.0))
    return rows.withColumn("logdet", logdet).select(*keys, *_FIT)


def _distance() -> Column:
    """Squared Mahalanobis distance by forward substitution in the factor."""
    z: list[Column] = []
    for i in range(DIMS):
        z.append(reduce(lambda a, k: a - F.col(f"l{i}{k}") * z[k], range(i), F.col(f"x{i}") - F.col(f"m{i}")) / F.col(f"l{i}{i}"))
    return reduce(lambda a, b: a + b, [v * v for v in z])


def _moments() -> list[Column]:
    return [*[F.avg(f"x{i}").alias(f"m{i}") for i in range(DIMS)], *[F.covar_pop(f"x{i}", f"x{j}").alias(f"c{i}{j}") for i, j in _PAIRS]]


def starting_estimates(stats: DataFrame) -> DataFrame:
    """(g, start, m*, l*, logdet): a start each from the MAD, the spatial signs and the plain moments."""
    med = keep_table(stats.groupBy("g").agg(*[F.percentile_approx(f"x{i}", 0.5, 1000).alias(f"m{i}") for i in range(DIMS)]), "mcd_median")
    off = stats.join(small(med, GROUP_ROWS), "g")
    mad = off.groupBy("g").agg(*[F.first(f"m{i}").alias(f"m{i}") for i in range(DIMS)], *[(1.4826 * F.percentile_approx(F.abs(F.col(f"x{i}") - F.col(f"m{i}")), 0.5, 1000)).alias(f"s{i}") for i in range(DIMS)])
    mad = keep_table(mad, "mcd_mad")
    wide = off.join(small(mad.select("g", *[f"s{i}" for i in range(DIMS)]), GROUP_ROWS), "g")
    z = [(F.col(f"x{i}") - F.col(f"m{i}")) / F.greatest(f"s{i}", F.lit(FLOOR[i] ** 0.5)) for i in range(DIMS)]
    norm = F.greatest(F.sqrt(reduce(lambda a, b: a + b, [v * v for v in z])), F.lit(1e-9))
    signs = wide.groupBy("g").agg(*[F.avg(z[i] * z[j] / (norm * norm)).alias(f"c{i}{j}") for i, j in _PAIRS])
    floor = lambda i, j: F.lit(FLOOR[i] if i == j else 0.0)
    scale = lambda i: F.greatest(f"s{i}", F.lit(FLOOR[i] ** 0.5))
    one = _fitted(mad, {(i, j): F.pow(f"s{i}", 2) if i == j else F.lit(0.0) for i, j in _PAIRS}, "g")
    two = _fitted(mad.join(signs, "g"), {(i, j): DIMS * F.col(f"c{i}{j}") * scale(i) * scale(j) + floor(i, j) for i, j in _PAIRS}, "g")
    three = _fitted(stats.groupBy("g").agg(*_moments()), {(i, j): F.col(f"c{i}{j}") + floor(i, j) for i, j in _PAIRS}, "g")
    starts = [x.withColumn("start", F.lit(n)) for n, x in enumerate((one, two, three))]
    return reduce(lambda a, b: a.unionByName(b), starts)


def robust_estimates(stats: DataFrame, share: float = KEEP_SHARE, steps: int = STEPS) -> DataFrame:
    """One row a group `g` of `stats` (g, x0..x4): means m*, Cholesky factor l*, logdet and scale of the distances."""
    # a start's own determinant is of all rows: the first step always counts
    now = keep_table(starting_estimates(stats).withColumn("logdet", F.lit(float("inf"))), "mcd_start")
    settled: list[DataFrame] = []
    for _ in range(steps):
        if now.isEmpty():
            break
        near = stats.join(small(now.drop("logdet"), GROUP_ROWS), "g").withColumn("d", _distance())
        bound = keep_table(near.groupBy("g", "start").agg(F.percentile_approx("d", share, 1000).alias("bound")), "mcd_bound")
        core = near.join(small(bound, GROUP_ROWS), ["g", "start"]).where("d <= bound")
        cov = {(i, j): F.col(f"c{i}{j}") + F.lit(FLOOR[i] if i == j else 0.0) for i, j in _PAIRS}
        new = _fitted(core.groupBy("g", "start").agg(*_moments()), cov, "g", "start")
        both = keep_table(new.join(now.select("g", "start", F.struct(*_FIT).alias("old")), ["g", "start"]), "mcd_step")
        falls = F.col("logdet") < F.col("old.logdet") - SETTLED
        settled.append(both.where(~falls).select("g", "start", "old.*"))
        now = both.where(falls).drop("old")
    else:
        if not now.isEmpty():
            raise RuntimeError(f"the concentration steps did not settle in {steps}")
    if not settled:
        settled = [now]
    every = reduce(lambda a, b: a.unionByName(b), settled)
    best = every.groupBy("g").agg(F.min_by(F.struct(*_FIT), F.struct("logdet", "start")).alias("fit")).select("g", "fit.*")
    best = keep_table(best, "mcd_best")
    last = stats.join(small(best, GROUP_ROWS), "g").withColumn("d", _distance())
    scale = last.groupBy("g").agg((F.percentile_approx("d", 0.5, 1000) / CHI_MEDIAN).alias("scale"))
    return keep_table(best.join(scale, "g").withColumn("scale", F.greatest("scale", F.lit(1.0))), "mcd")


def quality_rules(docs: DataFrame, cutoff: float = CUTOFF, least: int = LEAST_ROWS) -> DataFrame:
    """Per row of `docs` (doc_id, text, lang, source): the base counts, base_failed, distance and kept."""
    base = keep_table(base_statistics(docs.select("doc_id", "text", "lang", "source"), ("lang", "source")), "base_counts")
    sizes = base.groupBy("lang", "source").agg(F.count(F.lit(1)).alias("n"))
    langs = sizes.groupBy("lang").agg(F.sum("n").alias("all_n")).withColumnRenamed("lang", "l2")
    name = lambda c: F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit("null"))
    group = F.when(F.col("n") >= least, F.concat_ws("\x00", name("lang"), name("source"))).when(F.col("all_n") >= least, name("lang")).otherwise("all")
    named = keep_table(sizes.join(langs, F.col("lang").eqNullSafe(F.col("l2"))).select(F.col("lang").alias("l3"), F.col("source").alias("s3"), group.alias("g")), "groups")
    keys = base.join(small(named, GROUP_ROWS), F.col("lang").eqNullSafe(F.col("l3")) & F.col("source").eqNullSafe(F.col("s3"))).drop("l3", "s3")
    stats = keys.select("*", *[x.alias(f"x{i}") for i, x in enumerate(transformed())])
    stats = keep_table(stats, "statistics")
    fits = robust_estimates(stats.where("not base_failed").select("g", *[f"x{i}" for i in range(DIMS)]))
    far = stats.join(small(fits, GROUP_ROWS), "g", "left").withColumn("distance", _distance() / F.col("scale"))
    return far.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & (F.coalesce("distance", F.lit(0.0)) <= cutoff)).alias("kept"), "distance", "n_upper", "n_lines", "lang", "source",
    )


def kept_documents(docs: DataFrame, cutoff: float = CUTOFF) -> DataFrame:
    """The rows of `docs` that the rules keep, with all their columns.

    The verdict depends on the text, lang and source only, so it is joined back on a hash of these.
    """
    key = F.xxhash64("doc_id", "text", "lang", "source")
    verdict = quality_rules(docs.select(key.alias("doc_id"), "text", "lang", "source"), cutoff)
    gone = keep_table(verdict.where("not kept").select(F.col("doc_id").alias("__gone")).distinct(), "rejected")
    return docs.withColumn("__key", key).join(small(gone, GONE_ROWS), F.col("__key") == F.col("__gone"), "left_anti").drop("__key")
