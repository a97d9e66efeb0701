"""WARC archives: writing pages with revisit records, and reading them back by boundary-chain verification.

Writing is Spark's text writer with the records' end as line separator, reading its text reader with the record magic as
separator, so both work on whatever store Spark can reach, and large files are read in splits. A piece of a file that follows the
magic is a candidate record: it may as well be payload that holds the magic. Each candidate names the offset at which its header says
that its successor starts. Tasks shorten the chains inside their split; pointer jumping between splits, from offset 0 of
each file, finds the candidates that a file's chain really reaches; all others are given back to the payloads they were cut from.

Defined cases: null html is the empty payload; a null url or page_id has no header line and reads back as null; repeated rows are written
each, and all rows with the smallest page_id of a payload are responses; a file that does not begin with a record yields
nothing; an empty table gives an empty archive and no rows; further columns are not archived.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fairshare.llm.common import release, saved, scratch_path

#: Fixed values of the format.
MAGIC = "WARC/1.1\r\n"
END = "\r\n\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Payloads below this many bytes are never revisits.
LEAST_SHARED = 100


def _record_id(page_id: Column) -> Column:
    h = F.md5(F.concat(F.lit("page "), F.coalesce(page_id.cast("string"), F.lit("null"))))
    return F.concat_ws("-", F.substring(h, 1, 8), F.substring(h, 9, 4), F.substring(h, 13, 4), F.substring(h, 17, 4), F.substring(h, 21, 12))


def _line(name: str, value: Column) -> Column:
    """A header line, or nothing for null."""
    return F.coalesce(F.concat(F.lit(f"{name}: "), value, F.lit("\r\n")), F.lit(""))


def _safe(uri: Column) -> Column:
    for char, code in ((" ", "%20"), ("\r", "%0D"), ("\n", "%0A"), ("\t", "%09")):
        uri = F.replace(uri, F.lit(char), F.lit(code))
    return uri


def records(pages: DataFrame, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """One record per page as a string without its end: a response, or a revisit of the response with an equal payload."""
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("payload")).withColumns({"digest": F.sha2(F.encode("payload", "UTF-8"), 256), "size": F.octet_length("payload")})
    first = rows.where(F.col("size") >= LEAST_SHARED).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1 and first is not null").select(F.col("digest").alias("_d"), "first")
    first = saved(first, "shared")  # of known size: Spark sends it to the pages where it is small, and shuffles both otherwise
    known = rows.join(first, (F.col("digest") == F.col("_d")) & (F.col("size") >= LEAST_SHARED), "left")
    again = F.coalesce(F.col("page_id") != F.col("first"), F.col("first").isNotNull())
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("size").cast("string"), F.lit("\r\n\r\n"))
    block = F.concat(http, F.when(again, F.lit("")).otherwise(F.col("payload")))
    urn = lambda c: F.concat(F.lit("<urn:uuid:"), _record_id(c), F.lit(">"))
    head = F.concat(
        F.lit(MAGIC),
        _line("WARC-Type", F.when(again, F.lit("revisit")).otherwise(F.lit("response"))),
        _line("WARC-Record-ID", urn(F.col("page_id"))),
        _line("WARC-Date", F.lit(date)),
        _line("WARC-Target-URI", _safe(F.col("url"))),
        _line("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.col("digest"))),
        _line("WARC-Profile", F.when(again, F.lit(REVISIT_PROFILE))),
        _line("WARC-Refers-To", F.when(again, urn(F.col("first")))),
        _line("Page-Id", F.col("page_id").cast("string")),
        _line("Content-Type", F.lit("application/http; msgtype=response")),
        _line("Content-Length", F.octet_length("block").cast("string")),
        F.lit("\r\n"),
    )
    return known.withColumn("block", block).select(F.concat(head, F.col("block")).alias("value"))


def write_warc(pages: DataFrame, path: str, most_records: int = 200_000) -> None:
    records(pages).write.option("lineSep", END).option("maxRecordsPerFile", most_records).text(path)


def _follow(batches: Iterator[pa.RecordBatch] | pa.Table) -> pa.Table:
    """Within one split: for each candidate the first offset of its chain that lies outside the split's candidates."""
    t = batches
    off, nxt = t.column("off").to_pylist(), t.column("nxt").to_pylist()
    out: dict[int, int] = {}
    for o, n in sorted(zip(off, nxt, strict=True), reverse=True):
        out[o] = out.get(n, n)
    keys = sorted(out)
    return pa.table({"file": pa.array([t.column("file")[0].as_py()] * len(keys), pa.string()), "off": pa.array(keys, pa.int64()), "exit": pa.array([out[k] for k in keys], pa.int64())})


def _mark(entries: pa.Table, candidates: pa.Table) -> pa.Table:
    """Within one split: the candidates that the chains from the entries pass."""
    step = dict(zip(candidates.column("off").to_pylist(), candidates.column("nxt").to_pylist(), strict=True))
    seen: set[int] = set()
    for o in entries.column("off").to_pylist():
        while o in step and o not in seen:
            seen.add(o)
            o = step[o]
    file = candidates.column("file")[0].as_py() if candidates.num_rows else ""
    block = candidates.column("block")[0].as_py() if candidates.num_rows else 0
    keys = sorted(seen)
    return pa.table({"file": pa.array([file] * len(keys), pa.string()), "block": pa.array([block] * len(keys), pa.int64()), "off": pa.array(keys, pa.int64())})


def _pieces(spark: SparkSession, path: str) -> DataFrame:
    """The pieces of the files between two magics, as the reader finds them: file, block (its split), at (rising within it), value."""
    meta = F.col("_metadata")
    return spark.read.option("lineSep", MAGIC).text(path).select("value", meta["file_path"].alias("file"), meta["file_block_start"].alias("block"), F.monotonically_increasing_id().alias("at"))


def _parsed(value: Column) -> dict[str, Column]:
    """The fields of a record's text after its magic, in steps that each use those before."""
    field = lambda name: F.nullif(F.regexp_extract("head", rf"(?im)^{name}: *([^\r\n]*)", 1), F.lit(""))
    return {
        "head": F.substring_index(value, END, 1),
        "rest": F.substring(value, F.length("head") + len(END) + 1, F.length(value)),
        "http": F.substring_index("rest", END, 1),
        "payload": F.substring(F.col("rest"), F.length("http") + len(END) + 1, F.length("rest") - F.length("http") - 2 * len(END)),
        "record_id": field("WARC-Record-ID"),
        "record_type": field("WARC-Type"),
        "page_id": field("Page-Id").try_cast("long"),
        "url": field("WARC-Target-URI"),
        "refers_id": field("WARC-Refers-To"),
        "digest": F.substring_index(field("WARC-Payload-Digest"), ":", -1),
        "http_size": F.regexp_extract("http", r"(?im)^Content-Length: *(\d{1,15})", 1).try_cast("long"),
    }


def _with_fields(rows: DataFrame) -> DataFrame:
    for name, column in _parsed(F.col("value")).items():
        rows = rows.withColumn(name, column)
    return rows.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_sha256": F.sha2(F.encode("payload", "UTF-8"), 256)})


FIELDS = ("record_id", "record_type", "page_id", "url", "refers_id", "digest", "http_size", "payload_bytes", "payload_sha256")


def candidates(spark: SparkSession, path: str) -> DataFrame:
    """Every candidate record without its payload: file, block, at, size, off, nxt (null: no record's header), and its fields."""
    rows = _with_fields(_pieces(spark, path))
    length = F.regexp_extract("head", r"(?im)^Content-Length: *(\d{1,15})\s*$", 1)
    lines = saved(rows.select("file", "block", "at", F.octet_length("value").cast("long").alias("size"), F.when(length != "", F.octet_length("head") + length.try_cast("long") + 2 * len(END)).alias("told"), *FIELDS), "warc")
    step = F.col("size") + len(MAGIC)
    blocks = lines.groupBy("file", "block").agg(F.sum(step).alias("n"), F.min("at").alias("first"))
    upto = Window.partitionBy("file").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    starts = blocks.select(F.col("file").alias("_f"), F.col("block").alias("_b"), F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("_start"), F.col("first").alias("_first"))
    inside = Window.partitionBy("file", "block").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    placed = lines.withColumn("_in", F.coalesce(F.sum(step).over(inside), F.lit(0))).join(starts, (F.col("file") == F.col("_f")) & (F.col("block") == F.col("_b")))
    off = F.col("_start") + F.col("_in") - len(MAGIC)
    out = saved(placed.select("file", "block", (F.col("at") - F.col("_first")).alias("at"), "size", off.alias("off"), (off + len(MAGIC) + F.col("told")).alias("nxt"), *FIELDS).where("off >= 0"), "offsets")
    release(lines)
    return out


def reachable(found: DataFrame) -> DataFrame:
    """(file, block, off) of the candidates that the chain from each file's start passes.

    Each round doubles the splits that a jump passes, and rounds go on until no more candidates are reached.
    """
    real = found.where("nxt is not null").select("file", "block", "off", "nxt")
    jump = saved(real.groupBy("file", "block").applyInArrow(_follow, "file string, off bigint, exit bigint"), "jump")
    reached = saved(real.where("off = 0").select("file", "off").distinct(), "reached")
    n = reached.count()
    while True:
        more = reached.join(jump, ["file", "off"]).select("file", F.col("exit").alias("off")).join(real.select("file", "off"), ["file", "off"], "left_semi")
        reached = saved(reached.unionByName(more).distinct(), "reached")
        if (now := reached.count()) == n:
            break
        n = now
        far = jump.select("file", F.col("off").alias("exit"), F.col("exit").alias("beyond"))
        jump = saved(jump.join(far, ["file", "exit"], "left").select("file", "off", F.coalesce("beyond", "exit").alias("exit")), "jump")
    entries = saved(reached.join(real, ["file", "off"]).select("file", "block", "off"), "entries")
    return entries.groupBy("file", "block").cogroup(real.groupBy("file", "block")).applyInArrow(_mark, "file string, block bigint, off bigint")


def read_warc(spark: SparkSession, path: str, with_payload: bool = False) -> DataFrame:
    """The records of the archives: the columns of ``FIELDS``, and ``payload`` if asked for.

    A record without the magic inside is one piece, and its fields are those of its candidate. Only pieces of the others, and
    all if payloads are asked for, are read a second time.
    """
    found = candidates(spark, path)
    true = reachable(found).select(F.col("file").alias("_f"), F.col("off").alias("_o"))
    marked = found.join(true, (F.col("file") == F.col("_f")) & (F.col("off") == F.col("_o")), "left").withColumn("own", F.col("_o").isNotNull())
    # the record that each piece belongs to: the last true offset at or before it, in its split or an earlier one
    blocks = marked.groupBy("file", "block").agg(F.max(F.when(F.col("own"), F.col("off"))).alias("last"))
    before = Window.partitionBy("file").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    carried = blocks.select(F.col("file").alias("_cf"), F.col("block").alias("_cb"), F.max("last").over(before).alias("_carried"))
    inside = Window.partitionBy("file", "block").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    owned = marked.withColumn("_last", F.max(F.when(F.col("own"), F.col("off"))).over(inside)).join(carried, (F.col("file") == F.col("_cf")) & (F.col("block") == F.col("_cb")))
    whole = F.col("own") & (F.col("off") + len(MAGIC) + F.col("size") == F.col("nxt"))
    owned = saved(owned.select("file", "block", "at", "size", "off", "own", F.coalesce("_last", "_carried").alias("owner"), whole.alias("whole"), *FIELDS).where("owner is not null"), "owned")
    release(found)
    again = owned if with_payload else owned.where("not whole")
    out = [*FIELDS, *["payload"] * with_payload]
    plain = owned.where("whole").select(*FIELDS)
    keys = again.select("file", "block", "at", "off", "owner", F.col("size").alias("_size"))
    if not with_payload and keys.isEmpty():
        return plain
    read = _pieces(spark, path)
    # places are counted within a split, as the planner may deal splits over other tasks this time
    first = read.groupBy("file", "block").agg(F.min("at").alias("_first"))
    pieces = read.join(first, ["file", "block"]).withColumn("at", F.col("at") - F.col("_first")).select("file", "block", "at", "value")
    right = F.coalesce(F.octet_length("value") == F.col("_size"), F.lit(False))
    texts = keys.join(pieces, ["file", "block", "at"], "left").withColumn("value", F.when(right, F.col("value")).otherwise(F.raise_error(F.lit("the archive changed, or was split otherwise, between two reads"))))
    parts = F.transform(F.sort_array(F.collect_list(F.struct("off", "value"))), lambda x: x["value"])
    joined = _with_fields(texts.groupBy("file", "owner").agg(F.array_join(parts, MAGIC).alias("value")))  # a record's own pieces
    return joined.select(*out) if with_payload else plain.unionByName(joined.select(*out))


def round_trip(pages: DataFrame) -> DataFrame:
    """Writes ``pages``, reads the archives back: page_id, payload_bytes, payload_digest, record_type, refers_to."""
    spark = pages.sparkSession
    path = scratch_path(spark, "archive")
    write_warc(pages, path)
    read = read_warc(spark, path)
    response = F.col("record_type") == "response"
    narrow = saved(read.select("record_id", "page_id", "record_type", "refers_id", F.when(response, F.col("payload_bytes")).otherwise(F.col("http_size")).alias("payload_bytes"), F.when(response, F.col("payload_sha256")).otherwise(F.col("digest")).alias("payload_digest")), "records")
    kept = narrow.where(response).groupBy(F.col("record_id").alias("_r")).agg(F.min("page_id").alias("_p"))
    out = narrow.where(~response).join(kept, F.col("refers_id") == F.col("_r"), "left").withColumnRenamed("_p", "refers_to")
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type"]
    return out.select(*columns, "refers_to").unionByName(narrow.where(response).select(*columns, F.lit(None).cast("long").alias("refers_to")))
