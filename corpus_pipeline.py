"""A corpus pipeline of five stages over ``documents``; each stage's result is written and reread.

1. quality classifier: documents scored below ``QUALITY`` go;
2. SimHash near-dedup: of each group of exact or near copies the least doc_id stays
   (verified similarity of five-word shingles of 0.8 or more);
3. benchmark decontamination: documents with a verified benchmark overlap go;
4. secret scans: every secret found is replaced by a mark, ``n_chars`` follows;
5. best-fit packing: tokenised pieces and their sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trifold import scratch
from trifold.llm import bpe, decontam, packing, quality, secrets, simhash

#: Documents whose quality score is less are rejected.
QUALITY = 0.3
#: Near copies: an exact similarity (Jaccard) of the sets of five-word shingles of ``SIMILAR`` or more.
#: SimHash candidates differ in at most RADIUS of 256 bits: similarity s of sets of equal size means a
#: share arccos(2s / (1 + s)) / pi of differing bits, 38.8 +- 5.7 bits at s = 0.8, so 58 bits propose
#: 99.9 % of pairs at that similarity.  They meet in buckets of 20 bands of 5 least hashes: 99.96 % at
#: s = 0.8, whatever the size of the table.
SIMILAR, RADIUS, LANES, WORDS = 0.8, 58, 4, 5


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Fitted on labelled rows of the documents at hand; clean documents stay."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality.fit(docs, labels, F.lit(True))
    return quality.score(docs, model, docs.columns, "__score").filter(F.col("__score") >= QUALITY).select(*docs.columns)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group stays, whatever its doc_id: repeated and null ids are judged by their own text."""
    rows = simhash.similar_texts(docs.select("doc_id", "text"), words=WORDS, least=SIMILAR, radius=RADIUS, lanes=LANES)
    kept = F.col("doc_id").eqNullSafe(F.col("best_id")) & (F.col("t") == F.col("best_t"))
    mine = lambda d: d.select(F.col("doc_id").alias("__id"), F.col("t").alias("__t"))
    same = lambda d: F.col("__doc").eqNullSafe(d["__id"]) & (F.col("__text") == d["__t"])
    gone = mine(rows.filter(~kept)).distinct()
    keyed = docs.withColumn("__doc", F.col("doc_id").cast("long")).withColumn("__text", simhash.text_key(F.col("text")))
    left = keyed.join(gone, same(gone), "left_anti")
    # rows with equal id and text
    again = mine(rows.filter(kept)).groupBy("__id", "__t").agg(F.count("*").alias("n")).filter("n > 1").select("__id", "__t")
    if not again.isEmpty():
        once = left.join(again, same(again), "left_semi").dropDuplicates(["__doc", "__text"])
        left = left.join(again, same(again), "left_anti").unionByName(once)
    return left.select(*docs.columns)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = secrets.scan(docs, scratch.new_path(spark, "secrets-ledger"), out="__spans")
    masked = found.withColumn("text", secrets.redacted(F.col("text"), F.col("__spans")))
    masked = masked.withColumn("n_chars", F.when(F.size("__spans") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars")))
    return masked.select(*docs.columns)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(docs, bpe.vocabulary_path())
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("quality classifier", quality_classifier),
    ("SimHash near-dedup", simhash_near_dedup),
    ("benchmark decontamination", benchmark_decontamination),
    ("secret scans", secret_scans),
    ("best-fit packing", best_fit_packing),
]

#: SQL expresses neither the classifier's fit nor the packing; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        path = scratch.new_path(spark, f"pipeline-{k}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
