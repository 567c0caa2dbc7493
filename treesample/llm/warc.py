"""WARC archives: writing with revisit records, and reading back with boundary-chain verification.

Writing: pages with equal payloads of at least ``least_bytes`` bytes are stored once, as the response of the
largest id; the others become revisit records. Each partition is written as one archive file by Spark's own
writer, so any store that Spark writes to will do and a lost task is written again. A record ends with two
line ends; the writer's line separator supplies the last byte.

Reading: files are split by Spark at the record magic, so the magic inside a payload splits it too. Each task
measures its pieces: where a piece begins, whether it starts with a sound header and where a record with that
header would end (its successor). Pieces whose successor is the next piece form runs; jumps go from run to
run, and pointer jumping from the start of each file keeps only what a chain of sound records reaches. All
other pieces belong to the payload of the record before them, which is put together again.

Defined cases: null html is an empty payload; empty payloads and short ones are always responses; pages that
share an id are records of their own (the larger position of equal ids has no meaning, so equal payloads with
equal ids refer to that id); a payload may hold whole WARC records; an empty table gives an empty result.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

MAGIC = "WARC/1.1\r\n"
DATE = "2024-01-01T00:00:00Z"


def decide(pages: DataFrame, least_bytes: int = 1000) -> DataFrame:
    """``pages`` (page_id, url, payload) with payload_digest, payload_bytes, record_type and refers_to."""
    known = pages.withColumn("payload_digest", F.sha1("payload")).withColumn("payload_bytes", F.octet_length("payload").cast("long"))
    copies = known.where(F.col("payload_bytes") >= least_bytes).groupBy("payload_digest").agg(F.max("page_id").alias("first_id"), F.count("*").alias("k")).where("k > 1")
    # Written out, so that the size is known and only a small table of copies is sent to all executors.
    copies = common.stored(copies.select(F.col("payload_digest").alias("copied"), "first_id"), "warc-copies")
    out = known.join(copies, (known["payload_digest"] == copies["copied"]) & (known["payload_bytes"] >= least_bytes), "left")
    revisit = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return out.select("page_id", "url", "payload", "payload_digest", "payload_bytes", F.when(revisit, "revisit").otherwise("response").alias("record_type"), F.when(revisit, F.col("first_id")).alias("refers_to"))


def write_archives(records: DataFrame, path: str, least_bytes: int = 1000) -> None:
    """Writes the rows of ``decide`` as uncompressed WARC 1.1 files below ``path``."""
    text = lambda x: F.coalesce(x.cast("string"), F.lit("null"))
    body = F.when(F.col("record_type") == "revisit", F.lit("").cast("binary")).otherwise(F.col("payload"))
    clean = F.regexp_replace(F.coalesce("url", F.lit("")), "[\\r\\n]", "")
    head = F.concat(
        F.lit(MAGIC + "WARC-Type: "), "record_type", F.lit("\r\nWARC-Record-ID: <urn:page:"), text(F.col("page_id")), F.lit(">\r\nWARC-Date: " + DATE + "\r\nWARC-Target-URI: "), clean,
        F.lit("\r\nWARC-Payload-Digest: sha1:"), "payload_digest", F.lit("\r\nWARC-Payload-Length: "), text(F.col("payload_bytes")),
        F.when(F.col("record_type") == "revisit", F.concat(F.lit("\r\nWARC-Refers-To: <urn:page:"), text(F.col("refers_to")), F.lit(">"))).otherwise(F.lit("")),
        F.lit("\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"),
    )
    record = F.concat(head.cast("binary"), body, F.lit("\r\n\r").cast("binary"))
    records.select(record.cast("string").alias("value")).write.option("lineSep", "\n").text(path)


_FIELD = re.compile(rb"(?m)^([A-Za-z-]+):[ \t]*(.*?)\r?$")
_PIECE = "path string, block long, rel long, size long, head long, content long, type string, id string, refers string, url string, declared string, digest string, bytes long, data binary"


def _header(piece: bytes) -> tuple[int, dict] | None:
    """Length of the header behind the magic and its fields, if it is sound."""
    end = piece.find(b"\r\n\r\n")
    if end < 0:
        return None
    fields = {k.lower(): v for k, v in _FIELD.findall(piece[: end + 2])}
    if not {b"warc-type", b"warc-record-id", b"content-length"} <= fields.keys() or not fields[b"content-length"].isdigit():
        return None
    return end + 4, fields


def _pieces(batches):
    """Measures pieces; offsets are relative to the first piece of their file block."""
    import hashlib

    rel: dict[tuple, int] = {}
    sep = len(MAGIC)
    for batch in batches:
        out = []
        for path, block, piece in zip(*(c.to_pylist() for c in batch.columns)):
            at = rel.get((path, block), 0)
            # the text in front of a file's first magic is no record; all other pieces follow a magic
            rel[path, block] = at + len(piece) + sep
            found = _header(piece)
            row = [path, block, at, len(piece), None, None, None, None, None, None, None, None, None, None]
            if found:
                n, f = found
                content = int(f[b"content-length"])
                say = lambda k: f[k].decode("utf-8", "replace") if k in f else None  # noqa: E731, B023
                row[4:11] = [n, content, say(b"warc-type"), say(b"warc-record-id"), say(b"warc-refers-to"), say(b"warc-target-uri"), say(b"warc-payload-digest")]
                if n + content + 4 == len(piece):
                    row[11:13] = [hashlib.sha1(piece[n : n + content]).hexdigest(), content]
            if row[11] is None:
                row[13] = piece
            out.append(row)
        cols = list(zip(*out)) if out else [[]] * 14
        kinds = [pa.string(), *[pa.int64()] * 5, *[pa.string()] * 6, pa.int64(), pa.binary()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[x.split()[0] for x in _PIECE.split(", ")])


def _bytes(batches):
    """Every piece with its place, numbered as in ``_pieces``."""
    rel: dict[tuple, int] = {}
    for batch in batches:
        places = []
        for path, block, piece in zip(*(c.to_pylist() for c in batch.columns)):
            places.append(rel.get((path, block), 0))
            rel[path, block] = places[-1] + len(piece) + len(MAGIC)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(places, pa.int64()), batch.column(2)], names=["path", "block", "rel", "data"])


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """(path, offset, type, id, refers, url, declared, digest, bytes) of each record of the archives."""
    raw = spark.read.option("lineSep", MAGIC).text(path)
    raw = raw.select(F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_block_start").alias("block"), F.col("value").cast("binary").alias("value"))
    pieces = common.stored(common.map_arrow(raw, _pieces, _PIECE), "warc-pieces")
    sep = len(MAGIC)
    # Piece k of a file begins behind the magic at the summed lengths of those before it.
    blocks = pieces.groupBy("path", "block").agg(F.sum(F.col("size") + sep).alias("length"))
    before = Window.partitionBy("path").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.withColumn("base", F.coalesce(F.sum("length").over(before), F.lit(0))).drop("length")
    placed = pieces.join(blocks, ["path", "block"]).withColumn("offset", F.col("base") + F.col("rel") - sep)
    in_file = Window.partitionBy("path").orderBy("offset")
    meta = placed.select("path", "block", "rel", "offset", "size", (F.col("offset") + sep + F.col("head") + F.col("content") + 4).alias("next")).where("offset >= 0")
    meta = meta.withColumn("following", F.coalesce(F.lead("offset").over(in_file), F.col("offset") + sep + F.col("size")))
    broken = ~F.coalesce(F.col("next") == F.col("following"), F.lit(False))
    meta = meta.withColumn("after", F.lag(broken.cast("int"), 1, 0).over(in_file)).withColumn("run", F.sum("after").over(in_file))
    meta = common.stored(meta.select("path", "block", "rel", "offset", "next", "run"), "warc-links")
    # Every piece can jump to where its run ends: the successor of the run's last piece.
    exits = meta.groupBy("path", "run").agg(F.max_by("next", "offset").alias("exit"), F.min("offset").alias("low"))
    exits = common.stored(exits, "warc-exits")
    landing = meta.join(exits.select("path", "run", "exit"), ["path", "run"])
    jump = landing.select("path", F.col("run").alias("from_run"), "exit").distinct().join(
        meta.select("path", F.col("offset").alias("exit"), F.col("run").alias("to_run")), ["path", "exit"]
    ).select("path", "from_run", F.col("exit").alias("land"), "to_run")
    jump = common.stored(jump, "warc-jumps")
    # reached: (path, run, land): a chain enters the run at offset land
    reached = common.stored(meta.groupBy("path").agg(F.min("offset").alias("land")).join(meta.select("path", F.col("offset").alias("land"), "run"), ["path", "land"]).select("path", "run", "land"), "warc-reached")
    hops = jump
    while not hops.isEmpty():
        more = reached.select("path", F.col("run").alias("from_run")).join(hops, ["path", "from_run"]).select("path", F.col("to_run").alias("run"), "land")
        grown = common.stored(reached.unionByName(more).distinct(), "warc-reached")
        if grown.count() == reached.count():
            break
        reached = grown
        far = hops.select("path", F.col("from_run").alias("to_run"), F.col("to_run").alias("last"), F.col("land").alias("final"))
        hops = common.stored(hops.join(far, ["path", "to_run"]).select("path", "from_run", F.col("last").alias("to_run"), F.col("final").alias("land")), "warc-hops")
    entry = reached.groupBy("path", "run").agg(F.min("land").alias("land"))
    real = meta.join(entry, ["path", "run"], "left").withColumn("real", F.coalesce((F.col("offset") >= F.col("land")) & F.col("next").isNotNull(), F.lit(False)))
    heads = real.withColumn("owner", F.last(F.when(F.col("real"), F.col("offset")), True).over(in_file)).select("path", "block", "rel", "offset", "real", "owner")
    known = pieces.join(heads, ["path", "block", "rel"])
    fields = ("type", "id", "refers", "url", "declared")
    whole = known.where("real and digest is not null").select("path", "offset", *fields, "digest", "bytes")
    owners = common.stored(known.where("real and digest is null").select("path", F.col("offset").alias("owner"), *fields, "head", "content"), "warc-owners")
    if owners.isEmpty():
        return whole
    parts = known.join(owners.select("path", "owner"), ["path", "owner"], "left_semi").select("path", "block", "rel", "owner", "offset", "data")
    parts = common.stored(parts, "warc-parts")
    # Pieces that looked like whole records have left their bytes behind; those few are read once more.
    missing = parts.where("data is null").drop("data")
    again = common.map_arrow(raw, _bytes, "path string, block long, rel long, data binary").join(missing, ["path", "block", "rel"])
    full = parts.where("data is not null").unionByName(again)
    bodies = full.groupBy("path", "owner").agg(F.sort_array(F.collect_list(F.struct("offset", "data"))).alias("parts"))
    glued = F.array_join(F.transform("parts", lambda p: F.hex(p["data"])), MAGIC.encode().hex().upper())
    mended = owners.join(bodies, ["path", "owner"]).withColumn("body", F.unhex(F.substring(glued, 2 * F.col("head").cast("int") + 1, 2 * F.col("content").cast("int"))))
    mended = mended.select("path", F.col("owner").alias("offset"), *fields, F.sha1("body").alias("digest"), F.octet_length("body").cast("long").alias("bytes"))
    return whole.unionByName(mended)


def report(pages: DataFrame) -> DataFrame:
    """Writes and reads the archives; one row for each page as the records say, with the digest and the length
    of the full payload (of a revisit, from the response it refers to)."""
    spark = pages.sparkSession
    rows = pages.select("page_id", F.col("url").cast("string").alias("url"), F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload"))
    path = common.scratch(spark, "warc")
    write_archives(decide(rows), path)
    number = lambda c: F.regexp_extract(c, "urn:page:(-?\\d+)", 1)
    records = read_archives(spark, path)
    found = records.select(F.expr("nullif(regexp_extract(id, 'urn:page:(-?\\\\d+)', 1), '')").cast("long").alias("page_id"), "type", F.when(F.col("type") == "revisit", number(F.col("refers")).cast("long")).alias("refers_to"), "digest", "bytes")
    found = common.stored(found, "warc-records")
    source = found.where("type = 'response'").join(found.where("type = 'revisit'").select(F.col("refers_to").alias("page_id")).distinct(), "page_id", "left_semi")
    source = source.groupBy("page_id").agg(F.max_by("digest", "bytes").alias("of_digest"), F.max("bytes").alias("of_bytes")).withColumnRenamed("page_id", "of_page")
    out = found.join(source, found["refers_to"] == source["of_page"], "left")
    return out.select("page_id", F.coalesce("of_bytes", "bytes").alias("payload_bytes"), F.coalesce("of_digest", "digest").alias("payload_digest"), F.col("type").alias("record_type"), "refers_to")
