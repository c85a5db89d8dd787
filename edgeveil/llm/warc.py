"""WARC writing, and reading by boundary-chain verification.

Writing: one record per page, as text lines whose separator is the two line ends that
close a record, so Spark's own writer makes the archives. Equal payloads of a minimum
size are stored once, under the largest page_id; the others are revisit records.

Reading: tasks read ranges of the archives, however large these are, as pieces that the end of a
record and the magic of the next one separate, and emit a candidate for every place where these stand, also inside
payloads. Places come from the pieces' lengths, added up by range. A candidate points
to the offset where its successor would begin by its own length header. Pointer jumping from
the start of each archive doubles the distance in each round, by joins of (archive, offset), and
marks what the chain reaches; the rest is rejected. A broken
chain (an end that is neither a candidate nor the end of the file) raises an error.

A record that lies whole in its piece is read as it is. For the others, those with the magic
inside, their archives are read once more, and the pieces between start and successor are joined.
WARC 1.0 and 1.1 are read, as they are or compressed as a whole, which makes an archive one range.

Defined results: null html is an empty payload; a null url writes no target header; null
page_id can be a revisit but is never referred to (a group of nulls alone is all
response); of repeated rows with the largest page_id all are responses; an empty table
gives an empty table; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.llm.common import remove, scratch, settle, table, written

LEAST_BYTES, ARCHIVE_BYTES = 1000, 16 << 20
END = "\r\n\r\n"
MAGIC = "WARC/1."  # the minor version and a line end follow
BETWEEN = END + MAGIC  # no header holds it
SPAN = 1 << 20
OUT = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload string"


def _record(payload: Column) -> Column:
    """The text of one record without the two line ends that close it."""
    page = F.coalesce(F.col("page_id").cast("string"), F.lit("none"))
    revisit = F.col("refers_to").isNotNull()
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("payload_bytes").cast("string"), F.lit(END))
    block = F.when(revisit, http).otherwise(F.concat(http, payload))
    target = F.when(F.col("url").isNotNull(), F.concat(F.lit("WARC-Target-URI: "), F.regexp_replace("url", r"[\r\n]", " "), F.lit("\r\n"))).otherwise("")
    refers = F.when(revisit, F.concat(F.lit("WARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest\r\nWARC-Refers-To: <urn:page:"), F.col("refers_to").cast("string"), F.lit(">\r\n"))).otherwise("")
    return F.concat(
        F.lit("WARC/1.0\r\nWARC-Type: "), F.when(revisit, "revisit").otherwise("response"), F.lit("\r\nWARC-Record-ID: <urn:page:"), page, F.lit(">\r\nWARC-Date: 2000-01-01T00:00:00Z\r\n"),
        target, refers, F.lit("WARC-Payload-Digest: sha1:"), F.col("payload_digest"), F.lit("\r\nContent-Type: application/http; msgtype=response\r\nContent-Length: "), F.octet_length(block).cast("string"), F.lit(END), block,
    )


def write_archives(pages: DataFrame, path: str, least_bytes: int = LEAST_BYTES, archive_bytes: int = ARCHIVE_BYTES, compression: str = "gzip") -> None:
    """pages(page_id, url, html), a plain read of a table -> archives of about archive_bytes; compressed ones are read whole by a task, others by ranges.

    Equal payloads are told apart on narrow rows, so that payloads move once, to their archive.
    """
    payload = F.coalesce("html", F.lit(""))
    p = pages.select("page_id", "url", payload.alias("payload"), F.octet_length(payload).cast("long").alias("payload_bytes"), F.sha1(payload).alias("payload_digest"), F.monotonically_increasing_id().alias("rid"))
    large = p.where(F.col("payload_bytes") >= least_bytes).select("rid", "page_id", "payload_digest")
    owners = large.groupBy("payload_digest").agg(F.max("page_id").alias("owner"), F.count("*").alias("n")).where("n > 1").select("payload_digest", "owner")
    refers = large.join(owners, "payload_digest").where(~F.col("page_id").eqNullSafe(F.col("owner"))).select("rid", F.col("owner").alias("refers_to"))
    total = pages.agg(F.sum(F.octet_length("html") + 600)).first()[0] or 0
    files = max(1, -(-total // archive_bytes))
    records = p.repartition(files, "rid").join(refers.repartition(files, "rid").hint("shuffle_hash"), "rid", "left")
    records.select(_record(F.col("payload")).alias("value")).write.option("lineSep", END).option("compression", compression).text(path)


def _pieces(spark: SparkSession, paths: list[str]) -> DataFrame:
    """file (its path's hash), path, part, nth, size, skip, value: what stands between magics, in the order of nth within the part (a range of the file).

    Only at the start of a file the magic is part of the piece: skip, its length, is left out of value.
    """
    lines = spark.read.option("recursiveFileLookup", "true").option("lineSep", BETWEEN).text(paths)
    first = (F.col("_metadata.file_block_start") == 0) & F.col("value").startswith(MAGIC)
    value = F.when(first, F.expr(f"substring(value, {len(MAGIC) + 1})")).otherwise(F.col("value"))
    return lines.select(F.xxhash64("_metadata.file_path").alias("file"), F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_block_start").alias("part"), F.monotonically_increasing_id().alias("nth"),
                        F.octet_length("value").cast("long").alias("size"), F.when(first, len(MAGIC)).otherwise(0).cast("long").alias("skip"), value.alias("value"))


def _placed(pieces: DataFrame) -> DataFrame:
    """pieces(file, part, nth, size, skip, ..) -> at, the offset of the magic before each piece, headed, whether it may head a record, and file_size, before compression."""
    step = F.col("size") + len(BETWEEN)
    parts = pieces.groupBy("file", "part").agg(F.sum(step).alias("long"))
    before = F.coalesce(F.sum("long").over(Window.partitionBy("file").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    whole = F.sum("long").over(Window.partitionBy("file")) - len(BETWEEN)
    parts = parts.select("file", "part", before.alias("base"), whole.alias("file_size"))
    inside = F.coalesce(F.sum(step).over(Window.partitionBy("file", "part").orderBy("nth").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    begin = F.col("base") + F.col("inside")
    placed = pieces.withColumn("inside", inside).join(parts, ["file", "part"]).withColumn("at", F.when(begin == 0, 0).otherwise(begin - len(MAGIC)))
    return placed.withColumn("headed", (begin == 0) == (F.col("skip") > 0)).drop("inside", "base")


def _field(name: str, pattern: str) -> Column:
    found = F.regexp_extract("head", rf"(?i)(?:^|\r\n){name}:[ \t]*{pattern}", 1)
    return F.when(found != "", found)


def _parsed(pieces: DataFrame) -> DataFrame:
    """pieces(value) -> start (of the block in the piece), length (of the block), body (start of the payload in the piece) and header fields."""
    p = pieces.withColumn("head", F.substring_index("value", END, 1))
    p = p.withColumn("start", F.octet_length("head").cast("long") + len(END))
    own = F.col("head").rlike(r"^[01]\r\n") & (F.col("start") <= F.octet_length("value"))
    p = p.withColumn("length", F.when(own, _field("Content-Length", r"(\d{1,18})[ \t]*(?:\r|$)").cast("long")))
    http = F.substring_index("value", END, 2)
    framed = F.substring(F.col("value").cast("binary"), F.col("start").cast("int") + 1, F.lit(5)) == F.lit("HTTP/").cast("binary")
    body = F.when(framed, F.octet_length(http).cast("long") + len(END)).otherwise(F.col("start"))
    inner = F.regexp_extract(http, r"(?is)\r\n\r\nHTTP/.*\r\nContent-Length:[ \t]*(\d{1,18})", 1)
    return p.withColumns({
        "body": body, "inner": F.when(inner != "", inner).cast("long"),
        "page_id": _field("WARC-Record-ID", r"<urn:page:(-?\d+)>").cast("long"), "url": _field("WARC-Target-URI", r"([^\r]*)"),
        "record_type": _field("WARC-Type", r"(\w+)"), "digest": _field("WARC-Payload-Digest", r"sha1:(\w+)"), "refers_to": _field("WARC-Refers-To", r"<urn:page:(-?\d+)>").cast("long"),
    })


def _payload() -> Column:
    """The bytes of the payload of a record that is whole in `value`."""
    return F.substring(F.col("value").cast("binary"), F.col("body").cast("int") + 1, (F.col("start") + F.col("length") - F.col("body")).cast("int"))


def chained(candidates: DataFrame, files: DataFrame) -> DataFrame:
    """candidates(file, file_size, at, to), files(file, path, file_size) -> (file, at): those that the chain from offset 0 of their file reaches."""
    spark = candidates.sparkSession
    reached = written(files.select("file", F.lit(0).cast("long").alias("at")), "warc-reached")
    jump = written(candidates.join(candidates.select("file", F.col("at").alias("to")), ["file", "to"], "left_semi").select("file", "at", "to"), "warc-jump")
    while not jump.isEmpty():
        further = written(reached.unionByName(reached.join(jump, ["file", "at"]).select("file", F.col("to").alias("at"))), "warc-reached")  # what is twice as far is new
        longer = written(jump.join(jump.select("file", F.col("at").alias("to"), F.col("to").alias("then")), ["file", "to"]).select("file", "at", F.col("then").alias("to")), "warc-jump")
        remove(spark, reached, jump)
        reached, jump = further, longer
    remove(spark, jump)
    ends = candidates.join(reached, ["file", "at"]).where("to = file_size").select("file")
    broken = files.where("file_size > 0").join(ends, "file", "left_anti").first()
    if broken:
        raise ValueError(f"broken record chain in {broken['path']}")
    return reached


def _put_together(spark: SparkSession, records: DataFrame, files: DataFrame) -> DataFrame:
    """records(file, at, to) -> file, at, value: the bytes of each from behind its magic on, joined over the magics inside."""
    paths = [r["path"] for r in files.join(records.select("file"), "file", "left_semi").collect()]  # archives, not records
    pieces = _placed(_pieces(spark, paths))
    value = F.when(F.col("headed") | (F.col("skip") == 0), F.col("value")).otherwise(F.concat(F.lit(MAGIC), "value"))
    pieces = pieces.select("file", F.col("at").alias("place"), value.alias("value"), F.floor(F.col("at") / SPAN).alias("span"))
    spans = records.select("file", "at", "to", F.explode(F.sequence(F.floor(F.col("at") / SPAN), F.floor((F.col("to") - 1) / SPAN))).alias("span"))
    inside = pieces.join(spans, ["file", "span"]).where("place >= at AND place < to")
    joined = inside.groupBy("file", "at").agg(F.array_sort(F.collect_list(F.struct("place", "value"))).alias("all"))
    return joined.select("file", "at", F.array_join(F.transform("all", lambda x: x["value"]), BETWEEN).alias("value"))


def read_archives(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row per record; payload is the stored one (null for revisits, or where payloads is off)."""
    left = F.octet_length("value") - F.col("start") - F.col("length")
    whole = (left == 0) | (left == len(END))  # the last record of a file has its end with it
    digest = F.when(F.col("record_type") == "revisit", F.col("digest")).otherwise(F.sha1(_payload()))
    size = F.when(F.col("record_type") == "revisit", F.col("inner")).otherwise(F.col("start") + F.col("length") - F.col("body"))
    held = F.when(F.col("record_type") != "revisit", _payload().cast("string")) if payloads else F.lit(None).cast("string")
    found = [F.col("record_type"), F.col("page_id"), F.col("url"), size.alias("payload_bytes"), digest.alias("payload_digest"), F.col("refers_to"), held.alias("payload")]
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    seen = _parsed(_pieces(spark, [path])).withColumn("whole", F.coalesce(whole, F.lit(False)))
    columns = ["file", "path", "part", "nth", "size", "skip", "start", "length", "whole"]
    seen = written(seen.select(*columns, *[F.when(F.col("whole"), c).alias(n) for c, n in zip(found, ["record_type", "page_id", "url", "payload_bytes", "payload_digest", "refers_to", "payload"], strict=True)]), "warc-pieces")
    placed = _placed(seen)
    files = written(placed.select("file", "path", "file_size").distinct(), "warc-files")
    to = F.col("at") + len(MAGIC) + F.col("start") + F.col("length") + len(END)
    placed = written(placed.where("headed AND length IS NOT NULL").withColumn("to", to).drop("path", "part", "nth", "size", "skip", "start", "length", "headed"), "warc-candidates")
    remove(spark, seen)
    reached = chained(placed.select("file", "file_size", "at", "to"), files)
    records = placed.join(reached, ["file", "at"])
    parts = written(records.where("NOT whole").select("file", "at", "to"), "warc-parts")
    out = records.where("whole").select(*names)
    if not parts.isEmpty():
        more = _parsed(_put_together(spark, parts, files)).select(*found).select(*names)
        out = out.unionByName(more)
    return out


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "warc")
    write_archives(table(spark, sf_dir, "pages").select("page_id", "url", "html"), path)
    settle(spark)
    return read_archives(spark, path, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


SQL = f"""
WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha1(coalesce(html, '')) AS payload_digest FROM pages),
o AS (SELECT payload_digest, max(page_id) AS owner FROM p WHERE payload_bytes >= {LEAST_BYTES} GROUP BY payload_digest HAVING count(*) > 1)
SELECT page_id, payload_bytes, p.payload_digest, CASE WHEN page_id IS DISTINCT FROM owner AND owner IS NOT NULL THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN page_id IS DISTINCT FROM owner THEN owner END AS refers_to
FROM p LEFT JOIN o ON p.payload_digest = o.payload_digest
"""
