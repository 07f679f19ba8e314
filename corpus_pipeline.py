"""Corpus pipeline over `documents`: quality, line dedup, near-duplicates, decontamination, packing.

Each stage takes (spark, docs, sf_dir), calls one operator of onepass.llm and returns what it keeps with the columns of
`documents` (the last returns the pieces of the packed sequences). Between stages the rows are written as Parquet.
Texts that a stage changes get a fresh n_chars.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from onepass.llm.common import Scratch
from onepass.llm.decontam import contaminated_spans
from onepass.llm.linededup import dedup_lines
from onepass.llm.neardup import near_duplicates
from onepass.llm.packing import pack_documents
from onepass.llm.quality import fit_quality, score_quality

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _keyed(docs: DataFrame) -> DataFrame:
    """`docs` with `_row`, a hash of id and text that stands for the row: ids may be null or shared by other texts."""
    return docs.withColumn("_row", F.xxhash64("doc_id", "text"))


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier scores at 0.5 or more.

    Null texts are empty texts, null metadata a value of its own; rows that share an id, or are the same, are judged one
    by one and alike if alike. An empty table gives an empty table. Further columns of `docs` are dropped.
    """
    model = fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_quality(docs, model, carry=COLUMNS).where("score >= 0.5").select(*COLUMNS)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without their later copies of runs of lines; those of which nothing is left go.

    Null texts are one empty line and stay as they are. First is the smallest doc_id (null before all), then the place;
    rows that share id and text are one document and come out alike, rows that share only the id are not.
    """
    out = dedup_lines(docs.select(*COLUMNS)).where("_n_removed < _n_lines")
    return out.withColumn("n_chars", F.when(F.col("_n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five words, similarity 0.8): that of the smallest id, null last,
    and among rows of one id the one with the smallest hash.

    Of rows that share id and text one stays. Texts without words (null, empty) are near-duplicates of nothing, but rows
    of them that share the id, too, are the same row.
    """
    keyed = _keyed(docs)
    groups = near_duplicates(keyed, id_col="_row").select(F.col("doc_id").alias("_row"), F.col("component_id").alias("_group"))
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "_row")
    first = keyed.select("doc_id", "_row").join(groups.distinct(), "_row").groupBy("_group").agg(F.min(order).alias("f")).select(F.col("f._row").alias("_row"))
    return keyed.join(first, "_row", "left_semi").dropDuplicates(["_row"]).select(*COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap with no benchmark item.

    Rows are dropped by id and text, so a null id drops nothing else and a shared id no other text. Null and empty texts
    and items overlap with nothing.
    """
    keyed = _keyed(docs)
    hit = contaminated_spans(keyed, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), id_col="_row").select(F.col("doc_id").alias("_row")).distinct()
    return keyed.join(hit, "_row", "left_anti").select(*COLUMNS)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 2048 tokens.

    A null or empty text is its end token alone. Every row is packed, repeated rows and ids included.
    """
    return pack_documents(docs)


STAGES = [
    ("quality classifier", quality_stage),
    ("line dedup", line_stage),
    ("MinHash near-dedup", near_duplicate_stage),
    ("benchmark decontamination", decontamination_stage),
    ("packing", packing_stage),
]

ORACLE_SQL = None  # a fitted classifier and a tokenizer are not SQL; tests hold the stages against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.table(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
