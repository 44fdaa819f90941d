"""A corpus pipeline of five operators: each stage reads the rows that its predecessor kept.

Stages: language identification (rows without a language go, null labels are filled), line dedup (repeated runs of lines leave the
texts), n-gram Jaccard join (one document of each class stays), benchmark decontamination (contaminated
documents go), and mixing (documents are sampled to target weights, with their number of copies).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigscreen.llm import decontaminate, jaccard, language, linededup, mixing
from sigscreen.llm.common import written


def keep_identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text parses better in one language than in the others, and better than byte by byte."""
    model = language.train(docs.where(~language.held_out()))
    found = language.identify(docs, model, keep=tuple(docs.columns), pred_col="_pred", score_col="_score", fewer_col="_fewer")
    return found.where("_pred <> 'und' and _score > 0 and _fewer").withColumn("lang", F.coalesce("lang", "_pred")).select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All repeated runs of lines leave the texts; rows stay, also empty ones, and null texts stay null."""
    out = linededup.dedup_lines(docs, divisor=1)
    lost = F.col(out.columns[-1]) > 0
    return out.withColumn("n_chars", F.when(lost, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))).select(*docs.columns)


def keep_one_of_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of similar texts the row with the smallest id stays; rows without words all stay."""
    return jaccard.one_per_class(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows with too many words of benchmark windows go; rows without words stay."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def sample_to_targets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows with at least one copy, with their topic, rate and copies; rows without words have none."""
    out = mixing.mix(docs)
    topic, _, rate, copies = out.columns[-4:]
    return out.where(F.col(copies) > 0).select(*docs.columns, topic, rate, copies)


STAGES = [
    ("language ID", keep_identified),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", keep_one_of_similar),
    ("benchmark decontamination", drop_contaminated),
    ("mixing to target weights", sample_to_targets),
]

#: Cross-parsing and raking have no form in SQL; tests/llm checks every stage against plain code.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = written(docs, f"stage-{i}")
    return docs
