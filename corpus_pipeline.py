"""A corpus from raw documents to token files, by the jobs of five corpus operators.

Each stage takes (spark, docs, sf_dir) and all that its predecessor kept; all but the last return the columns of
documents. Stages take null texts, keys, languages and sources, empty tables and further columns; rows that repeat a doc_id
count each for itself.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.llm.common import fresh_path, free_prefix, quoted, read, written
from boxmine.llm.decontaminate import drop_contaminated
from boxmine.llm.language import predict, reference_samples, train
from boxmine.llm.mixing import cycle, mix, word_count
from boxmine.llm.queries import tokenizer_path
from boxmine.llm.similar import prepared, similar_groups
from boxmine.llm.token_files import digest, write_ids
from boxmine.shipping import ship

#: SQL cannot express the stages; tests hold each against a brute-force version.
ORACLE_SQL = None


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of no language (null, empty, without a letter) go, and those without a `lang` get the predicted one. Nothing stays if no row is labelled."""
    ship(spark)
    model = train(reference_samples(docs, "lang", "text", "doc_id"))
    told = predict(docs, "text", model).where("lang_pred != 'und'")
    return told.withColumn("lang", F.coalesce("lang", "lang_pred")).select(*quoted(docs.columns))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents that share 0.8 of their five-word shingles, in steps, one row stays: of the smallest doc_id, nulls last.

    Links of SimHash deletion variants are verified by the shingles, which also bring the pairs that fingerprints miss. Null texts count as empty; those
    without a word are one group. Of rows alike in doc_id and text the one whose other columns have the smallest hash stays.
    """
    ship(spark)
    x = free_prefix(docs, "_stay")
    texts = docs.select(F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"), "text")
    rows = prepared(texts)
    named = rows.select("id", "hash", "node").join(similar_groups(rows, texts), "node", "left")
    groups = written(named.select("id", "hash", F.coalesce("root", "node").alias("root")), "groups")
    first = groups.groupBy("root", "id", "hash").agg(F.count("*").alias("rows")).groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "hash", "rows")).alias("s"))
    stay = written(first.select(F.col("s.id").alias(x), F.col("s.hash").alias(f"{x}_hash"), F.col("s.rows").alias(f"{x}_rows")), "stay")
    kept = docs.join(stay, F.col("doc_id").eqNullSafe(F.col(x)) & (F.xxhash64("text") == F.col(f"{x}_hash")))
    if stay.where(F.col(f"{x}_rows") > 1).isEmpty():
        return kept.select(*quoted(docs.columns))
    # rows of equal doc_id and text: the one whose other columns have the smallest hash
    own = [c for c, kind in zip(quoted(docs.columns), docs.dtypes, strict=True) if "map<" not in kind[1]]
    one = kept.where(F.col(f"{x}_rows") > 1).groupBy(x, f"{x}_hash").agg(F.min_by(F.struct(*quoted(docs.columns)), F.xxhash64(*own)).alias(f"{x}_row"))
    return kept.where(F.col(f"{x}_rows") == 1).select(*quoted(docs.columns)).union(one.select(f"{x}_row.*"))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, up to its error budget, go."""
    ship(spark)
    return drop_contaminated(docs, "text", read(spark, sf_dir, "benchmark"), "item_id", "text")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources by weights 3, 1, 2, repeating, to 150% of all words; a document comes as often as the mix takes it."""
    ship(spark)
    x = free_prefix(docs, "_size")
    mixed = mix(docs.withColumn(x, word_count("text")), "doc_id", "source", x, cycle(3, 1, 2), share=1.5)
    return mixed.where("copies > 0").withColumn(f"{x}_copy", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*quoted(docs.columns))


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files; returns what they hold of each document."""
    ship(spark)
    path = fresh_path(spark, "corpus-tokens")
    write_ids(docs, "doc_id", "text", tokenizer_path(), path)
    return digest(spark, path)


STAGES = [
    ("language ID", identify_language),
    ("SimHash near-dedup", drop_near_duplicates),
    ("benchmark decontamination", decontaminate),
    ("mixing sources to target weights", mix_sources),
    ("token-ID / binary output", write_tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = written(docs, "stage")
    return docs
