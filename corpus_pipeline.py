"""A corpus pipeline of five stages, each written as Parquet and read again as the next one's documents.

Stages keep all columns of documents, whatever their names: their own columns have names that no input column has.
Null texts count as empty; rows that repeat are documents of their own; an empty table passes through empty.
"""

from __future__ import annotations

from chronorank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronorank.llm import decontaminate, mixing, quality, simhash, token_store
from chronorank.llm.store import materialize, numbered


def _free(docs: DataFrame, name: str) -> str:
    """``name``, lengthened until no column has it."""
    while name in docs.columns:
        name += "_"
    return name


def _named(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` with a column that names each row, and that column's name."""
    name = _free(docs, "_row")
    return numbered(docs, "doc_id", name), name


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no rule of the cascade rejects. Null and empty texts have too few words and go; repeated rows are
    judged each."""
    return quality.keep_good(docs)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of every component of near copies: Jaccard similarity of five-word shingles
    of at least 0.8, checked exactly, among pairs that SimHash fingerprints and bands propose. Null and empty texts are
    copies of each other; of equal doc_ids the first row stays; null doc_ids come first."""
    rows, name = _named(docs)
    mine = rows.select(F.col(name).alias("row"), "doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("line"))
    firsts = mine.groupBy(F.md5("line").alias("digest")).agg(F.min(F.struct("doc_id", "row")).alias("first"))
    firsts = materialize(firsts.select("first", F.col("first.row").alias("ln")), "firsts")
    distinct = mine.select(F.col("row").alias("ln"), "line").join(firsts.select("ln"), "ln", "left_semi")
    trees = simhash.near_copies(materialize(distinct, "distinct")).withColumnRenamed("node", "ln")
    kept = firsts.join(trees, "ln", "left").groupBy(F.coalesce("root", "ln")).agg(F.min("first").alias("first"))
    return rows.join(kept.select(F.col("first.row").alias(name)), name, "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark. Null and empty texts are clean."""
    rows, name = _named(docs)
    found = decontaminate.scan(rows, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), id_col=name)
    dirty = found.where("n_hit > 0").select(F.col("doc_id").alias(name))
    return rows.join(dirty, name, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the mix takes it; texts without words have no size and leave."""
    rows, name = _named(docs)
    many = _free(rows, "_copies")
    mixed = mixing.mix(rows, id_col=name).select(F.col("doc_id").alias(name), F.col("copies").alias(many)).where(f"{many} > 0")
    repeated = rows.join(mixed, name).withColumn(many, F.explode(F.expr(f"sequence(1, cast({many} as int))")))
    return repeated.select(*[F.col(f"`{c}`") for c in docs.columns])


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token store of the mix, read back: doc_id, start, n_tokens, ids_crc32. A null text is its end id alone."""
    return token_store.roundtrip(docs, _tokenizer_assets.path("word_bpe_49k.json"), 2)


STAGES = [
    ("quality rules", quality_rules),
    ("SimHash near-dedup", simhash_near_dedup),
    ("benchmark decontamination", benchmark_decontamination),
    ("mixing sources to target weights", source_mixing),
    ("token-ID / binary output", token_output),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name.split()[0]}")
    return docs
