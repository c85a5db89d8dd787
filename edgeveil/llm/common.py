"""Helpers shared by the text operators."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeveil.functions.driver import give_back

#: A run of anything but the six ASCII blanks, and the blanks themselves.
WORD = r"[^\x20\x09-\x0D]+"
BLANKS = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the session's spark.checkpoint.dir. Only in local mode, where all is one machine, another is set if it names none."""
    jsc = spark.sparkContext._jsc.sc()
    if jsc.getCheckpointDir().isEmpty():
        named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
        if not named and not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(named or f"{tempfile.gettempdir()}/checkpoints/edgeveil")
    return jsc.getCheckpointDir().get()


def scratch(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Cuts the lineage: df as a Parquet table in the shared folder."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    give_back(spark)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, *frames: DataFrame | str) -> None:
    """Deletes scratch tables that nothing reads any more."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop
    for f in frames:
        for path in {x.rsplit("/", 1)[0] for x in f.inputFiles()} if isinstance(f, DataFrame) else {f}:
            p = hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def settle(spark: SparkSession) -> None:
    """Frees the shuffle files of finished queries: Spark removes them once the driver has collected what refers to them."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    give_back(spark)


def numbered(docs: DataFrame) -> DataFrame:
    """(rec, rid): every row as a struct, whatever its columns are called, and its place in the read."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("rec"), F.monotonically_increasing_id().alias("rid"))


def let(value: Column, body) -> Column:
    """body(value), where value is evaluated once although body names it more than once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column, pattern: str = BLANKS) -> Column:
    """The words between runs of `pattern`; no words for null or blank text."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), pattern), lambda w: w != "")
