"""Bipartite graphs from tables. Vertex ids are 0..n-1; domains are public and come from dimension tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.functions.driver import give_back
from edgeveil.functions.noise import Noise


@dataclass(frozen=True)
class BipartiteGraph:
    """edges([seed long,] u long, v long), distinct, with u < n1 and v < n2; with a seed, a graph for each run."""

    edges: DataFrame
    n1: int
    n2: int

    def swapped(self) -> BipartiteGraph:
        seed = ["seed"] if "seed" in self.edges.columns else []
        return BipartiteGraph(self.edges.select(*seed, F.col("v").alias("u"), F.col("u").alias("v")), self.n2, self.n1)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the session's spark.checkpoint.dir. Only in local mode, where all is one machine, another is set if it names none."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = context.getConf().get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(named or f"{tempfile.gettempdir()}/checkpoints/edgeveil")
    return context._jsc.sc().getCheckpointDir().get()


def released(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table in the folder that all executors share; cuts the lineage."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    give_back(spark)
    return spark.read.schema(df.schema).parquet(path)


def dropped(*tables: DataFrame) -> None:
    """Deletes tables of `released` that nothing reads any more."""
    for t in tables:
        hadoop = t.sparkSession.sparkContext._jvm.org.apache.hadoop
        for path in {x.rsplit("/", 1)[0] for x in t.inputFiles()}:
            p = hadoop.fs.Path(path)
            p.getFileSystem(t.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@contextmanager
def moved_once(spark: SparkSession) -> Iterator[None]:
    """Within it, shuffle files go when the job that made them is over, not when the driver happens to collect its garbage."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


#: Recipes by name: edges, size of the upper layer, size of the lower layer; the text is both Spark and DuckDB SQL.
RECIPES = {
    "bulk": ("SELECT DISTINCT l_suppkey AS u, l_partkey AS v FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 40", "SELECT count(*) FROM supplier", "SELECT count(*) FROM part"),
    "ret": ("SELECT DISTINCT l_suppkey AS u, l_partkey AS v FROM lineitem WHERE l_returnflag = 'R'", "SELECT count(*) FROM supplier", "SELECT count(*) FROM part"),
    "all": ("SELECT DISTINCT l_suppkey AS u, l_partkey AS v FROM lineitem", "SELECT count(*) FROM supplier", "SELECT count(*) FROM part"),
    "nation": ("SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS u, l_partkey AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey", "SELECT count(*) FROM nation", "SELECT count(*) FROM part"),
    "hour": ("SELECT DISTINCT user_id AS u, CAST((day(ts) - 1) * 24 + hour(ts) AS BIGINT) AS v FROM events", "SELECT max(user_id) + 1 FROM events", "SELECT 720"),
    "day": ("SELECT DISTINCT user_id AS u, CAST(day(ts) - 1 AS BIGINT) AS v FROM events", "SELECT max(user_id) + 1 FROM events", "SELECT 30"),
    # small graphs: line numbers and quantities of a few lines
    "literal": ("SELECT DISTINCT CAST(l_linenumber - 1 AS BIGINT) AS u, CAST(l_quantity - 1 AS BIGINT) AS v FROM lineitem WHERE l_discount = 0.1 AND l_tax = 0.08 AND l_returnflag = 'R'", "SELECT 7", "SELECT 50"),
    "literal_more": ("SELECT DISTINCT CAST(l_linenumber - 1 AS BIGINT) AS u, CAST(l_quantity - 1 AS BIGINT) AS v FROM lineitem WHERE l_discount = 0.1 AND l_tax = 0.08", "SELECT 7", "SELECT 50"),
}
#: Recipes with names or documents for a layer, as DuckDB SQL; `RELATIONS` has them for Spark.
DUCK = RECIPES | {
    "brand": ("SELECT DISTINCT o_custkey AS u, b.v FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN (SELECT p_brand AS name, row_number() OVER (ORDER BY p_brand) - 1 AS v FROM (SELECT DISTINCT p_brand FROM part)) b ON b.name = p_brand", "SELECT count(*) FROM customer", "SELECT count(DISTINCT p_brand) FROM part"),
    "prop": ("SELECT DISTINCT user_id AS u, CAST(json_extract_string(props, '$.k') AS BIGINT) AS v FROM events WHERE event_type = 'purchase' AND json_extract_string(props, '$.k') IS NOT NULL", "SELECT max(user_id) + 1 FROM events", "SELECT 100"),
    "type": ("SELECT DISTINCT user_id AS u, b.v FROM events JOIN (SELECT event_type AS name, row_number() OVER (ORDER BY event_type) - 1 AS v FROM (SELECT DISTINCT event_type FROM events)) b ON b.name = event_type", "SELECT max(user_id) + 1 FROM events", "SELECT count(DISTINCT event_type) FROM events"),
    "doc": ("SELECT w.doc_id AS u, b.v FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '([a-z]{3,})', 1)) AS name FROM documents) w JOIN (SELECT name, row_number() OVER (ORDER BY name) - 1 AS v FROM (SELECT name FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '([a-z]{3,})', 1)) AS name FROM documents) GROUP BY name ORDER BY count(*) DESC, name LIMIT 500)) b ON b.name = w.name", "SELECT max(doc_id) + 1 FROM documents", "SELECT 500"),
    "conv": ("SELECT DISTINCT w.conv_id AS u, b.v FROM (SELECT DISTINCT conv_id, unnest(regexp_extract_all(lower(text), '([a-z]{4,})', 1)) AS name FROM conversations) w JOIN (SELECT name, row_number() OVER (ORDER BY name) - 1 AS v FROM (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '([a-z]{4,})', 1)) AS name FROM conversations)) b ON b.name = w.name", "SELECT max(conv_id) + 1 FROM conversations", "SELECT count(DISTINCT name) FROM (SELECT unnest(regexp_extract_all(lower(text), '([a-z]{4,})', 1)) AS name FROM conversations)"),
    "link": ("SELECT DISTINCT w.page_id AS u, b.v FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS name FROM pages) w JOIN (SELECT name, row_number() OVER (ORDER BY name) - 1 AS v FROM (SELECT DISTINCT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS name FROM pages)) b ON b.name = w.name", "SELECT max(page_id) + 1 FROM pages", "SELECT count(DISTINCT name) FROM (SELECT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS name FROM pages)"),
}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _tokens(df: DataFrame, key: str, text: str, pattern: str, lower: bool = True) -> DataFrame:
    body = F.lower(text) if lower else F.col(text)
    return df.select(F.col(key).alias("u"), F.explode(F.regexp_extract_all(body, F.lit(pattern), F.lit(1))).alias("name")).distinct()


def dense_ids(names: DataFrame) -> DataFrame:
    """names(name), distinct -> (name, v): their places 0..n-1 in order, counted by ranges rather than in one task."""
    ranged = released(names.repartitionByRange("name").select("name", F.spark_partition_id().alias("part")), "names")
    sizes = ranged.groupBy("part").agg(F.count("*").alias("n"))  # a row per range
    before = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy("name")) - 1
    return ranged.withColumn("inside", inside).join(before, "part").select("name", (F.col("before") + F.col("inside")).cast("long").alias("v"))


def _named(edges: DataFrame, names: DataFrame, n1: int) -> BipartiteGraph:
    """edges(u, name) with the names that count as the lower layer."""
    ids = released(dense_ids(names), "ids")
    return BipartiteGraph(edges.join(ids, "name").select(F.col("u").cast("long").alias("u"), "v").distinct(), n1, ids.count())


def _most(df: DataFrame, column: str) -> int:
    return int((df.agg(F.max(column)).first()[0] if df.columns else 0) or -1) + 1


def _brand(spark, d):
    part = read(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), F.col("p_brand").alias("name"))
    rows = read(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(read(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("u")), "l_orderkey").join(part, "l_partkey")
    return _named(rows.select("u", "name").distinct(), part.select("name").distinct(), read(spark, d, "customer").count())


def _prop(spark, d):
    e = read(spark, d, "events")
    k = F.from_json("props", "k long")["k"]
    return BipartiteGraph(e.where("event_type = 'purchase'").select(F.col("user_id").alias("u"), k.alias("v")).where("v is not null").distinct(), _most(e, "user_id"), 100)


def _type(spark, d):
    e = read(spark, d, "events").select(F.col("user_id").alias("u"), F.col("event_type").alias("name"))
    return _named(e.distinct(), e.select("name").distinct(), _most(e, "u"))


def _doc(spark, d, most: int = 500):
    docs = read(spark, d, "documents").select("doc_id", "text")
    w = released(_tokens(docs, "doc_id", "text", "([a-z]{3,})"), "tokens")
    names = w.groupBy("name").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "name").limit(most).select("name")
    return _named(w, names, _most(docs, "doc_id"))


def _conv(spark, d):
    c = read(spark, d, "conversations").select("conv_id", "text")
    w = released(_tokens(c, "conv_id", "text", "([a-z]{4,})"), "tokens")
    return _named(w, w.select("name").distinct(), _most(c, "conv_id"))


def _link(spark, d):
    pages = read(spark, d, "pages").select("page_id", "html")
    w = released(_tokens(pages, "page_id", "html", 'href="([^"]*)"', lower=False), "links")
    return _named(w, w.select("name").distinct(), _most(pages, "page_id"))


RELATIONS = {"brand": _brand, "prop": _prop, "type": _type, "doc": _doc, "conv": _conv, "link": _link}


def load(spark: SparkSession, sf_dir: str, name: str) -> BipartiteGraph:
    if name in RELATIONS:
        return RELATIONS[name](spark, sf_dir)
    sql, n1, n2 = RECIPES[name]
    tables = {t: read(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "nation", "supplier", "part", "events") if any(t in x.split() for x in (sql, n1, n2))}
    named = lambda text: spark.sql(" ".join("{" + w + "}" if w in tables else w for w in text.split()), **{t: tables[t] for t in tables if t in text.split()})
    size = lambda text: int(named(text).first()[0] or 0)
    return BipartiteGraph(named(sql), size(n1), size(n2))


def random_graphs(spark: SparkSession, n1: int, n2: int, densities: dict[int, float], kind: str = "xxhash64", graph_of: int = 1, cells: DataFrame | None = None) -> BipartiteGraph:
    """A random graph for each run: densities by run; runs with the same seed // graph_of share a graph. Each cell, of all or of those given as (u, v), is an edge with that chance, by keyed noise."""
    runs = spark.createDataFrame([(s, float(x)) for s, x in densities.items()], "seed long, density double")
    every = cells if cells is not None else spark.range(n1 * n2).select(F.floor(F.col("id") / n2).alias("u"), (F.col("id") % n2).alias("v"))
    cells = every.crossJoin(F.broadcast(runs))
    draw = Noise(0, kind).uniform("graph", F.col("u"), F.col("v"), seed=F.floor(F.col("seed") / graph_of))
    return BipartiteGraph(cells.where(draw < F.col("density")).select("seed", "u", "v"), n1, n2)


def graph_from_relation(df: DataFrame, u: str, v: str, n1: int, n2: int, where: str | None = None) -> BipartiteGraph:
    """Any relation: SQL expressions for whole-number ids of both layers and a filter; ids outside the public domains and nulls go."""
    e = (df.where(where) if where else df).select(F.expr(u).cast("long").alias("u"), F.expr(v).cast("long").alias("v"))
    return BipartiteGraph(e.where(f"u >= 0 and u < {n1} and v >= 0 and v < {n2}").distinct(), n1, n2)


def from_edge_list(spark: SparkSession, path: str, n1: int, n2: int, sep: str = " ", base: int = 1) -> BipartiteGraph:
    """An edge list as text, with % comments; ids start at `base`."""
    e = spark.read.schema("u long, v long").csv(path, sep=sep, comment="%")
    return graph_from_relation(e, f"u - {base}", f"v - {base}", n1, n2)


def from_json(spark: SparkSession, path: str, n1: int, n2: int) -> BipartiteGraph:
    """A graph as JSON lines {"u": .., "v": ..}."""
    return graph_from_relation(spark.read.schema("u long, v long").json(path), "u", "v", n1, n2)


def from_catalog(spark: SparkSession, name: str, u: str, v: str, n1: int, n2: int, where: str | None = None) -> BipartiteGraph:
    """A catalog table or a view."""
    return graph_from_relation(spark.table(name), u, v, n1, n2, where)


def save_bucketed(noisy: DataFrame, name: str, buckets: int = 16) -> None:
    """A noisy graph as a table bucketed by block, so that later joins on the block do not move it."""
    noisy.write.bucketBy(buckets, "blk").sortBy("blk", "u").mode("overwrite").saveAsTable(name)


def save_runs(runs: DataFrame, path: str, workload: str) -> None:
    """Adds rows of results to a table partitioned by workload."""
    runs.withColumn("workload", F.lit(workload)).write.mode("append").partitionBy("workload").parquet(path)


def stats(g: BipartiteGraph) -> DataFrame:
    d = lambda c: g.edges.groupBy(c).count().agg(F.max("count").alias("d"), F.count("*").alias("n"))
    up, low = d("u").select(F.col("d").alias("max_u"), F.col("n").alias("seen_u")), d("v").select(F.col("d").alias("max_v"), F.col("n").alias("seen_v"))
    m = g.edges.agg(F.count("*").alias("m"))
    one = m.crossJoin(up).crossJoin(low)  # single rows
    return one.select(F.lit(g.n1).cast("long").alias("n1"), F.lit(g.n2).cast("long").alias("n2"), "m", (F.col("m") / F.lit(float(g.n1 * g.n2))).alias("density"), "seen_u", "seen_v", "max_u", "max_v")
