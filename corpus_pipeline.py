"""A training corpus in five stages; each works on all that the stage before it kept.

STAGES: (name, function of (spark, docs, sf_dir)). All but the last return the columns of
`documents`; the last returns what the token files hold for each remaining row.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathrank.llm.decontamination import contaminated
from pathrank.llm.jaccard_join import similar_documents
from pathrank.llm.mixing import mix
from pathrank.llm.queries import bpe_path
from pathrank.llm.shared import staged, staged_path, table
from pathrank.llm.token_files import read_token_files, write_token_files
from pathrank.llm.toxicity import scored, train

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted toxic go; the model learns from labels whose crc32(doc_id) mod 4 is not 2."""
    labels = table(spark, sf_dir, "labels").where(F.pmod(F.crc32(F.col("doc_id").cast("string")), 4) != 2)
    model = train(docs, labels)
    return scored(docs, model, keep=COLUMNS).where("predicted = 0").select(COLUMNS)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts linked by 5-word shingles at a similarity of 0.8 or more that of the smallest id stays, once; rows without an id all stay.

    Rows of one id are judged each by its own text. Texts without words are linked with none.
    """
    named = docs.withColumn("print", F.xxhash64(F.col("text").cast("string")))
    found = similar_documents(docs, k=5, num=80, den=100, by_text=True, count_links=False).where("doc_id is not null")
    first = found.where("component is not null").groupBy("component").agg(F.min(F.struct("doc_id", "print")).alias("least")).select("least.*")
    alone = found.where("component is null").select("doc_id", "print")
    kept = named.join(first.union(alone).distinct(), ["doc_id", "print"], "left_semi").dropDuplicates(["doc_id", "print"])
    return kept.select(COLUMNS).union(docs.where("doc_id is null").select(COLUMNS))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    found = contaminated(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct()
    return docs.join(found, "doc_id", "left_anti").select(COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it; those with no words, of which it can take none, stay as they are."""
    times = F.when(F.col("size") > 0, F.expr("taken div size")).otherwise(F.lit(1)).cast("int")
    often = mix(docs, keep=COLUMNS).withColumn("times", times).where("times > 0")
    return often.withColumn("again", F.explode(F.sequence(F.lit(1), F.col("times")))).select("kept.*").select(COLUMNS)


def token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Encodes and writes every row in ascending id order, and reads the files back."""
    path = staged_path(spark, "pipeline-tokens")
    write_token_files(docs, path, bpe_path())
    return read_token_files(spark, path)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", one_of_each_group),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
    ("token_files", token_files),
]

#: SQL can express neither the learned scores nor the tokenizer; tests/llm has a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each one's rows written as Parquet and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
