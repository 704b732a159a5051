"""WARC archives of pages: writing with revisit records, reading by boundary chains.

Writing goes through Spark's text writer with the record end (two line breaks) as its line separator, so archives are plain
WARC/1.0 files in any file system Spark knows, committed task by task.

Reading splits the archives at the magic line, which Spark does in parallel within a file.  Every magic is a candidate
record; its header's length names the successor's offset.  Candidates whose successor is the next candidate of their block
form runs; runs point to the run their last successor lies in; pointer jumping from the file's start doubles the reach of
each round, and what it never reaches is payload that happens to hold the magic.  Headers themselves must not hold the magic:
the writer puts addresses in angle brackets, as WARC/1.0 has it, so none of its header lines can end like one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import counted, cut, read, shared_dir

MAGIC = "WARC/1.0\r\n"
END = "\r\n\r\n"
#: Payloads of fewer bytes are always stored.
LEAST_SHARED = 1000
#: Distinct shared payloads (digest and id, under 100 bytes each) up to which they are broadcast; beyond, they are joined.
MOST_BROADCAST = 200_000


def _no_breaks(c: Column) -> Column:
    return F.regexp_replace(F.coalesce(c.cast("string"), F.lit("")), r"[\r\n]", " ")


def write_archive(pages: DataFrame, path: str, *, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_shared: int = LEAST_SHARED) -> None:
    """One record a row; null payloads are empty, null urls blank.

    Of rows with equal payloads of least_shared bytes or more, those of the largest id are responses, the others revisit it.
    Rows that repeat the largest id are all responses; a null id is smaller than any other.
    """
    payload = F.coalesce(F.col(payload_col).cast("string"), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("id"), _no_breaks(F.col(url_col)).alias("url"), payload.alias("payload"))
    rows = rows.withColumns({"size": F.octet_length("payload"), "digest": F.sha1(F.col("payload").cast("binary"))})
    shared = rows.where(F.col("size") >= least_shared).groupBy(F.col("digest").alias("same")).agg(F.max("id").alias("keeper"), F.count(F.lit(1)).alias("n"))
    shared = cut(shared.where("n > 1 and keeper is not null").drop("n"))
    rows = rows.join(F.broadcast(shared) if counted(shared, MOST_BROADCAST) else shared, F.col("digest") == F.col("same"), "left")
    again = F.coalesce(F.col("keeper").isNotNull() & (F.col("id").isNull() | (F.col("id") < F.col("keeper"))), F.lit(False))
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("")), F.lit(">"))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("size"), F.lit(END))
    block = F.when(again, http).otherwise(F.concat(http, F.col("payload")))
    header = F.concat(
        F.lit(MAGIC + "WARC-Type: "), F.when(again, F.lit("revisit")).otherwise(F.lit("response")), F.lit("\r\nWARC-Record-ID: "), name(F.col("id")),
        F.lit("\r\nWARC-Date: 2000-01-01T00:00:00Z\r\nWARC-Target-URI: <"), F.col("url"), F.lit(">\r\nWARC-Payload-Digest: sha1:"), F.col("digest"), F.lit("\r\nX-Payload-Length: "), F.col("size"),
        F.when(again, F.concat(F.lit("\r\nWARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest\r\nWARC-Refers-To: "), name(F.col("keeper")))).otherwise(F.lit("")),
        F.lit("\r\nContent-Type: application/http; msgtype=response\r\nContent-Length: "), F.octet_length(block), F.lit(END),
    )
    rows.select(F.concat(header, block).alias("value")).write.option("lineSep", END).text(path)


def _field(header: Column, name: str) -> Column:
    found = F.regexp_extract(header, rf"(?im)^{name}:[ \t]*([^\r\n]*?)[ \t]*\r?$", 1)
    return F.when(found != "", found)


def _segments(spark: SparkSession, path: str) -> DataFrame:
    """What stands between magics: (file, block, seq, value); seq ascends within a block."""
    raw = spark.read.option("lineSep", MAGIC).text(path)
    return raw.select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("block"), F.monotonically_increasing_id().alias("seq"), "value")


def candidates(segments: DataFrame) -> DataFrame:
    """A row a segment: its offset (of the magic before it), the successor's offset if its header is sound, and the record's fields."""
    header = F.substring_index("value", END, 1)
    clen = F.expr("try_cast(length as long)")
    rows = segments.withColumn("header", header).withColumn("length", _field(F.col("header"), "Content-Length"))
    rows = rows.withColumns({"bytes": F.octet_length("value"), "head": F.octet_length("header") + len(END), "length": F.when(F.octet_length("header") < F.octet_length("value"), clen)})
    rows = rows.withColumn("http", F.substring_index(F.expr(f"substring(value, length(header) + {len(END) + 1})"), END, 1))
    rows = rows.withColumn("from", F.col("head") + F.octet_length("http") + len(END))
    whole = F.col("head") + F.col("length") <= F.col("bytes")
    payload = F.expr("substring(cast(value as binary), int(from) + 1, int(head + length - from))")
    return rows.select(
        "file", "block", "seq", "bytes", "head", "length", whole.alias("whole"), _field(F.col("header"), "WARC-Type").alias("record_type"), _field(F.col("header"), "WARC-Record-ID").alias("record"),
        _field(F.col("header"), "WARC-Refers-To").alias("refers"), _field(F.col("header"), "WARC-Target-URI").alias("url"), _field(F.col("header"), "WARC-Payload-Digest").alias("stated"),
        _field(F.col("header"), "X-Payload-Length").cast("long").alias("stated_bytes"), (F.col("head") + F.col("length") - F.col("from")).alias("payload_bytes"), F.when(whole, F.sha1(payload)).alias("digest"),
    )


def placed(found: DataFrame) -> DataFrame:
    """Adds off, the offset of each segment's magic, and to, the successor's; sums go by block first, so no file is one task's."""
    size = F.col("bytes") + len(MAGIC)
    inner = Window.partitionBy("file", "block").orderBy("seq").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    blocks = found.groupBy("file", "block").agg(F.sum(size).alias("n"))
    blocks = blocks.select("file", "block", (F.sum("n").over(Window.partitionBy("file").orderBy("block")) - F.col("n")).alias("before"))
    rows = found.withColumn("inner", F.sum(size).over(inner) - size).join(blocks, ["file", "block"])
    off = F.col("before") + F.col("inner") - len(MAGIC)
    return rows.select("*", off.alias("off"), (off + len(MAGIC) + F.col("head") + F.col("length") + len(END)).alias("to")).drop("inner", "before")


def reachable(rows: DataFrame) -> DataFrame:
    """The rows (with off and to) whose offset the chain from offset 0 of their file reaches."""
    sound = rows.where("off >= 0 and to is not null")
    order = Window.partitionBy("file", "block").orderBy("off")
    fresh = F.coalesce((F.lag("to").over(order) != F.col("off")).cast("int"), F.lit(1))
    sound = sound.withColumn("fresh", fresh).withColumn("run", F.sum("fresh").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    sound = cut(sound.drop("fresh"))
    exits = sound.groupBy("file", "block", "run").agg(F.max(F.struct("off", "to"))["to"].alias("land"))
    at = sound.select("file", F.col("off").alias("land"), F.col("block").alias("block2"), F.col("run").alias("run2"))
    jumps = cut(exits.join(at, ["file", "land"]).select("file", F.struct("block", "run").alias("run"), F.struct(F.col("block2").alias("block"), F.col("run2").alias("run")).alias("next"), "land"))
    start = sound.where("off = 0").select("file", F.struct("block", "run").alias("run"), F.col("off").alias("land"))
    reach, step, known = cut(start.select("file", "run")), jumps.select("file", "run", "next"), -1
    while (n := reach.count()) > known:
        known = n
        reach = cut(reach.join(step, ["file", "run"]).select("file", F.col("next").alias("run")).unionByName(reach).distinct())
        step = cut(step.join(step.select("file", F.col("run").alias("next"), F.col("next").alias("after")), ["file", "next"]).select("file", "run", F.col("after").alias("next")))
    lands = jumps.join(reach, ["file", "run"]).select("file", F.col("next").alias("run"), "land").unionByName(start)
    lands = lands.groupBy("file", "run.block", F.col("run.run").alias("run")).agg(F.min("land").alias("land"))
    return sound.join(lands, ["file", "block", "run"]).where("off >= land").drop("land", "run")


def _joined(segments: DataFrame, rows: DataFrame, split: DataFrame) -> DataFrame:
    """(file, off, payload_bytes, digest) of records whose payload holds magics: their segments are put together again."""
    step = 1 << 20
    wanted = split.select("file", F.col("off").alias("of"), "to", "head", "length", F.explode(F.expr(f"sequence(off div {step}, to div {step})")).alias("slot"))
    parts = rows.select("file", "block", "seq", "off", F.expr(f"off div {step}").alias("slot")).join(wanted, ["file", "slot"]).where("off >= of and off < to")
    texts = parts.join(segments, ["file", "block", "seq"]).groupBy("file", "of", "head", "length").agg(F.sort_array(F.collect_list(F.struct("off", F.col("value").cast("binary").alias("value")))).alias("parts"))
    whole = F.expr(f"aggregate(slice(parts, 2, size(parts)), parts[0].value, (a, p) -> concat(a, cast('{MAGIC[:8]}\\r\\n' as binary), p.value))")
    block = texts.select("file", F.col("of").alias("off"), whole.alias("all"), "head", "length").withColumn("block", F.expr("substring(all, int(head) + 1, int(length))"))
    start = F.expr("instr(decode(block, 'ISO-8859-1'), '\\r\\n\\r\\n') + 3")  # one character a byte
    return block.withColumn("start", start).select("file", "off", F.expr("length(block) - start").cast("int").alias("payload_bytes"), F.expr("sha1(substring(block, start + 1, length(block)))").alias("digest"))


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """(file, off, record_type, record, refers, url, stated, stated_bytes, payload_bytes, digest) of every record.

    digest and payload_bytes are of the payload as stored; stated ones are the header's (of the full payload, for revisits).
    """
    segments = _segments(spark, path)
    rows = cut(placed(cut(candidates(segments))))
    records = cut(reachable(rows))
    split = records.where("not whole")
    columns = ["file", "off", "record_type", "record", "refers", "url", "stated", "stated_bytes", "payload_bytes", "digest"]
    if split.isEmpty():
        return records.select(columns)
    again = cut(_joined(segments, rows, split.select("file", "off", "to", "head", "length")))
    mended = split.drop("payload_bytes", "digest").join(again, ["file", "off"])
    return records.where("whole").select(columns).unionByName(mended.select(columns))


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per page, from the archives: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    path = shared_dir(spark)
    write_archive(read(spark, sf_dir, "pages"), path)
    id_ = lambda c: F.expr(f"try_cast(regexp_extract({c}, '^<urn:page:(-?[0-9]+)>$', 1) as long)")
    revisit = F.col("record_type") == "revisit"
    return read_archive(spark, path).select(
        id_("record").alias("page_id"), F.when(revisit, F.col("stated_bytes")).otherwise(F.col("payload_bytes")).cast("long").alias("payload_bytes"),
        F.when(revisit, F.substring_index("stated", ":", -1)).otherwise(F.col("digest")).alias("payload_digest"), "record_type", id_("refers").alias("refers_to"),
    )


SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, strlen(h) AS payload_bytes, sha1(h) AS payload_digest FROM p),
k AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS keeper FROM d)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= {LEAST_SHARED} AND page_id < keeper THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN payload_bytes >= {LEAST_SHARED} AND page_id < keeper THEN keeper END AS refers_to FROM k
"""
