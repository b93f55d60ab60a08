"""The queries of this subpackage, registered by __spark_entry__ when it can be imported."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exact_dedup, mixing, near_dedup, packing, passages, quality_classifier, quality_rules, secrets, surrogates, toxicity
from .common import read


def tokenizer_file() -> str:
    """Vocabulary of the packing query; operators take the path as a parameter."""
    from equipart import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_minhash_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(read(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_pieces(read(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_file())


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    return quality_classifier.classify(read(spark, sf_dir, "documents").select("doc_id", "text"), read(spark, sf_dir, "labels"), held)


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(read(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")).drop("lang", "source")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.scan_secrets(read(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    return toxicity.classify(read(spark, sf_dir, "documents").select("doc_id", "text"), read(spark, sf_dir, "labels"), held)


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(read(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """`shards`: shard:words of the document's part in each shard of the mix, joined."""
    mixed = mixing.mix_sources(read(spark, sf_dir, "documents").select("doc_id", "text", "source")).drop("source")
    return mixed.withColumn("shards", F.concat_ws(",", F.transform("shards", lambda x: F.concat_ws(":", x["shard"], x["words"]))))


def op9_compact_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of documents with a passage that another document repeats."""
    return passages.repeated_passages(read(spark, sf_dir, "documents").select("doc_id", "text"))


def op10_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents; the text differs where n_entities is above 0."""
    return surrogates.replace_entities(read(spark, sf_dir, "documents").select("doc_id", "text"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages of corpus_pipeline.py, each written and read again."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_minhash_forest, op2_best_fit_packing, op3_quality_classifier, op4_quality_rules, op5_secret_scan, op6_toxicity, op7_exact_dedup, op8_mixing, op9_compact_windows, op10_surrogates, pipeline)}

_WORDS = r"list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda v: v <> '')"

ORACLES: dict[str, str] = {
    # all pairs that share a shingle, exact; links closed by recursion
    "op1_minhash_forest": f"""WITH RECURSIVE w AS (SELECT doc_id, {_WORDS} AS w FROM documents),
 s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s FROM w),
 x AS (SELECT doc_id, len(s) AS n, hash(unnest(s)) AS g FROM s),
 p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i, any_value(a.n) AS na, any_value(b.n) AS nb FROM x a JOIN x b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
 l AS (SELECT a, b FROM p WHERE 100 * i >= 75 * (na + nb - i)),
 r AS (SELECT doc_id AS a, doc_id AS b FROM s UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b),
 c AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
 SELECT doc_id, CAST(len(s) AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept FROM s JOIN c USING (doc_id)""",
    "op7_exact_dedup": r"""WITH n AS (SELECT doc_id, length(coalesce(text, '')) AS c, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS h FROM documents)
 SELECT doc_id, first_value(doc_id) OVER w AS keep_id, count(*) OVER (PARTITION BY h) AS group_size, doc_id = first_value(doc_id) OVER w AS kept, h AS text_sha256 FROM n WINDOW w AS (PARTITION BY h ORDER BY c DESC, doc_id)""",
}
