"""The corpus pipeline: language, near-duplicates, benchmark, mixture, shards.

Each stage takes (spark, docs, sf_dir), where docs is a plain read of what the stage before
it wrote, works on all of docs, and all but the last return the columns of documents. Rows
are told apart by their place in the read, so null and repeated ids are rows like any
other; an empty table gives an empty table; null and blank texts go at the first stage.
Extra columns pass through whatever they are called.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.llm import decontam, langid, mixing, neardup, sharding
from edgeveil.llm.common import numbered, remove, table, written

#: A text goes if its best language holds less of all language hits than this, or if less than this of its n-grams are known in it.
LEAST_SCORE, LEAST_KNOWN = 0.3, 0.15


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text has a language: no letters, no clear language, and letters that are no language's words go.

    The filter learns from all labelled rows of documents; null and empty texts go, ties and repeated rows are judged alike.
    """
    known = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("rec"), "text")
    out = langid.identify(rows, langid.learn(known))
    return out.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE) & (F.col("known") >= LEAST_KNOWN)).select("rec.*")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies: the first in the read. Null and blank texts are copies of each other."""
    found = neardup.near_duplicates(docs.select(F.monotonically_increasing_id().alias("doc_id"), "text"))
    first = found.where("doc_id = component_id").select(F.col("doc_id").alias("rid"))
    return numbered(docs).join(first.hint("shuffle_hash"), "rid", "left_semi").select("rec.*")


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without any item of the benchmark; null and empty texts stay."""
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix of sources takes them, none or up to twice; null sources are a source, null texts have no words."""
    return mixing.mix(docs)


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows with shard and slot; columns of documents by those names give way to the stage's own."""
    own = [c for c in docs.columns if c.lower() not in ("shard", "slot")]
    return sharding.shard(docs.select(*[F.col(f"`{c}`") for c in own])).select("rec.*", "shard", "slot")


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("decontaminate", decontaminate), ("mixture", mixture), ("shards", shards)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order over documents; a stage's table goes once the next one is written."""
    docs = held = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        after = written(stage(spark, docs, sf_dir), f"stage-{name}")
        if docs is not held:
            remove(spark, docs)
        docs = after
    return docs
