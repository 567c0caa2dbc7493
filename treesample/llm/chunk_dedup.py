"""Substring deduplication by content-defined chunks.

A gear hash rolls over the bytes of a text (each step doubles the hash and adds a random value of the byte); a
chunk ends where its low bits vanish, so ends depend on the last few bytes only and insertions shift chunks
without changing them. Ends that follow another one too closely are dropped, and stretches without ends are cut at
the smallest hashes of their surroundings. Chunks are compared by digest; a chunk that occurs in several documents is
repeated. A run of adjacent repeated chunks is a candidate only: each of its stretches is laid beside another document that
holds it and reaches out byte by byte to the end of what both share, since a shared passage loses up to a chunk and the
hash's window at each end. Spans of at least ``least_words`` words, counted where words begin, are reported.

Digest counts are combined before they are shuffled, and repeated digests are joined back under Spark's skew
handling, so a chunk that a third of all documents share is no hot spot.

Defined cases: null or empty text has no chunks; repeats inside one document alone are reported on demand (``inside``),
but never cut out; rows that share an id are one document, whose spans are placed in the last of its texts by code
points; the smallest id is the first holder, so there are no ties; a null id is left out, as its spans could not be told
apart.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from . import text as tx

#: Bytes that decide on an end (2^DOUBLINGS), bits that must vanish, least and greatest length.
DOUBLINGS, BITS, LEAST, GREATEST = 3, 4, 12, 128
#: Words of a span that is reported, and words in shared chunks that make a run of them a candidate.
LEAST_WORDS, SEED_WORDS = 50, 8
#: Bytes by which a span may reach out beyond its chunks at each end (chunks that differ are seldom longer), and bytes of
#: a chunk that go with them, as a character may cross its edge.
REACH, EDGE = 128, 4
#: Contexts that are made at a time.
STEP = 1 << 14


def gear(data: np.ndarray) -> np.ndarray:
    """The rolling hash at each byte, over the last 2^DOUBLINGS bytes. Older bytes are shifted further up, and
    the deciding bits lie above the window's shifts."""
    rng = np.random.Generator(np.random.PCG64(77))
    h = rng.integers(0, 1 << 32, 256, dtype=np.uint32)[data]
    width = 1
    for _ in range(DOUBLINGS):
        older = np.zeros_like(h)
        older[width:] = h[:-width] << np.uint32(width)
        h = h + older
        width *= 2
    return h


def chunk_ends(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Ends (exclusive, ascending) of the chunks of a block of texts; no chunk crosses texts, and none depends on
    another text of the block."""
    h = gear(data)
    cut = np.flatnonzero((h >> np.uint32(16)) & np.uint32((1 << BITS) - 1) == 0) + 1
    edge = off[1:][np.diff(off) > 0]
    begin = off[np.searchsorted(off, cut - 1, "right") - 1]
    whole = cut - begin >= 1 << DOUBLINGS  # the hash saw bytes of this text only
    cut, begin = cut[whole], begin[whole]
    # an end needs LEAST bytes without another candidate before it, and the start of its text
    before = np.concatenate([[-GREATEST], cut[:-1]])
    cut = cut[cut - np.maximum(begin, before) >= LEAST]
    ends = np.union1d(cut, edge)
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    more = []
    for r in np.unique(np.searchsorted(off, starts[ends - starts > GREATEST], "right") - 1).tolist():
        # in stretches without ends, the smallest hashes of their surroundings serve; they move with the text too
        lo, hi = int(off[r]), int(off[r + 1])
        own = gear(data[lo:hi])
        half = GREATEST // 4
        low = np.concatenate([np.full(half, 0xFFFFFFFF, np.uint32), own, np.full(half, 0xFFFFFFFF, np.uint32)])
        size = 1
        while size < 2 * half:
            low = np.minimum(low[:-size], low[size:])
            size *= 2
        found = np.flatnonzero(own == low[: len(own)]) + 1 + lo
        at = np.searchsorted(ends, found)
        last = lo - LEAST
        for e in found[ends[at] - starts[at] > GREATEST].tolist():  # periodic text has ties at each period
            if e - last >= LEAST:
                more.append(e)
                last = e
    return np.union1d(ends, np.array(more, np.int64)) if more else ends


def chunks(docs: DataFrame) -> DataFrame:
    """(doc_id, k, start, stop, n_words, digest) of all chunks; n_words counts words that begin in the chunk."""

    def run(batches):
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(1)):
                if not len(data):
                    continue
                ends = chunk_ends(data, off)
                starts = np.concatenate([[0], ends[:-1]])
                row = np.searchsorted(off, starts, "right") - 1
                w = tx.Words(data, off, "solid", hashed=False)
                words = np.searchsorted(w.starts, ends) - np.searchsorted(w.starts, starts)
                digest = tx.hash_spans(data, starts, ends, lower=False).view(np.int64)
                first = np.searchsorted(row, row)
                i32 = lambda v: pa.array(v.astype(np.int32))
                ids = batch.column(0).slice(lo, hi - lo).take(pa.array(row))
                yield pa.RecordBatch.from_arrays([ids, i32(np.arange(len(row)) - first), i32(starts - off[row]), i32(ends - off[row]), i32(words), pa.array(digest)], names=["doc_id", "k", "start", "stop", "n_words", "digest"])

    rows = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return common.map_arrow(rows, run, "doc_id long, k int, start int, stop int, n_words int, digest long")


def contexts(docs: DataFrame, asked: DataFrame) -> DataFrame:
    """(doc_id, k, start, stop, digest, words_before, before, n_before, after, n_after) of the chunks in ``asked``
    (doc_id, marks: 4 k + 1 for what stands before the chunk, + 2 for what follows it). Contexts hold ``REACH`` bytes and
    a few of the chunk itself; n_before and n_after: how many bytes of each stand before the chunk's edge."""

    def run(batches):
        for batch in batches:
            marks = batch.column(2)
            for lo, hi, data, off in tx.blocks(batch.column(1)):
                if not len(data):
                    continue
                ends = chunk_ends(data, off)
                starts = np.concatenate([[0], ends[:-1]])
                first = np.searchsorted(starts, off)  # of each text
                begins = tx.Words(data, off, "solid", hashed=False).starts
                part = marks.slice(lo, hi - lo)
                row = np.repeat(np.arange(hi - lo), np.asarray(part.value_lengths()))
                mark = np.asarray(part.flatten())
                at = first[row] + (mark >> 2)
                held = at < first[row + 1]  # rows that share an id may differ in length
                row, mark, at = row[held], mark[held], at[held]
                digest = tx.hash_spans(data, starts, ends, lower=False)
                ids, raw = batch.column(0).slice(lo, hi - lo), data.tobytes()
                for i in range(0, len(row), STEP):  # a long text may have very many
                    r, m, c = row[i : i + STEP], mark[i : i + STEP], at[i : i + STEP]
                    base, top, start, stop = off[r], off[r + 1], starts[c], ends[c]
                    b0, b1 = np.maximum(base, start - REACH - 1), np.minimum(top, start + EDGE)
                    a0, a1 = np.maximum(base, stop - EDGE), np.minimum(top, stop + REACH + 1)
                    words = np.searchsorted(begins, np.where(m & 1, start, stop)) - np.searchsorted(begins, base)
                    cuts = [pa.array([raw[u:v] if x & bit else None for u, v, x in zip(p.tolist(), q.tolist(), m.tolist())], pa.binary()) for p, q, bit in ((b0, b1, 1), (a0, a1, 2))]
                    long = lambda v: pa.array(v.astype(np.int64))
                    yield pa.RecordBatch.from_arrays(
                        [ids.take(pa.array(r)), long(m), long(start - base), long(stop - base), long(digest[c].view(np.int64)), long(words), cuts[0], long(start - b0), cuts[1], long(stop - a0)],
                        names=["doc_id", "mark", "start", "stop", "digest", "words", "before", "n_before", "after", "n_after"],
                    )

    rows = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(asked, "doc_id")
    rows = rows.groupBy("doc_id").agg(F.max("text").alias("text"), F.max("marks").alias("marks"))  # one row for each id, dealt as for the join
    return common.map_arrow(rows, run, "doc_id long, mark long, start long, stop long, digest long, words long, before binary, n_before long, after binary, n_after long")


def _begun(region: bytes, earlier: bytes) -> int:
    """Words that begin in a region of bytes; ``earlier`` is the byte that stands before it, if any."""
    n = len(region.split())
    return n - 1 if n and region[:1].strip() and earlier.strip() else n


def stretch_left(own: bytes, n_own: int, other: bytes, n_other: int) -> tuple[int, int]:
    """(bytes, words) by which equal bytes reach out before a chunk; negative where the chunk begins inside a character."""
    n = min(n_own, n_other, REACH)
    differ = int.from_bytes(own[n_own - n : n_own], "little") ^ int.from_bytes(other[n_other - n : n_other], "little")
    at = n_own - n + (differ.bit_length() + 7) // 8
    while at < len(own) and own[at] & 0xC0 == 0x80:
        at += 1
    return n_own - at, _begun(own[at:n_own], own[max(at - 1, 0) : at])


def stretch_right(own: bytes, n_own: int, other: bytes, n_other: int) -> tuple[int, int]:
    """(bytes, words) by which equal bytes reach out after a chunk; negative where the chunk ends inside a character."""
    n = min(len(own) - n_own, len(other) - n_other, REACH)
    differ = int.from_bytes(own[n_own : n_own + n], "big") ^ int.from_bytes(other[n_other : n_other + n], "big")
    at = n_own + n - (differ.bit_length() + 7) // 8
    while at and at < len(own) and own[at] & 0xC0 == 0x80:
        at -= 1
    return at - n_own, _begun(own[n_own:at], own[max(n_own - 1, 0) : n_own])


def _stretched(batches):
    for batch in batches:
        col = {n: batch.column(i).to_pylist() for i, n in enumerate(batch.schema.names)}
        out = [], []
        for left, a, na, b, nb in zip(col["is_left"], col["own"], col["n_own"], col["other"], col["n_other"]):
            by, words = (stretch_left if left else stretch_right)(a, na, b, nb)
            out[0].append(-by if left else by)
            out[1].append(-words if left else words)
        keep = ["doc_id", "run", "partner", "shift", "is_left"]
        edge = [x + y for x, y in zip(col["edge"], out[0])]
        words = [x + y for x, y in zip(col["words"], out[1])]
        yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in keep), pa.array(edge, pa.int64()), pa.array(words, pa.int64())], names=[*keep, "edge", "words"])


def candidates(docs: DataFrame, inside: bool) -> DataFrame:
    """(doc_id, run, partner, delta, k0, k1): stretches of chunks that stand in the same order in another document,
    chunk k here being chunk k + delta there. One partner serves for each chunk: the smallest holder, or the largest
    for the smallest holder itself."""
    every = chunks(docs).select("digest", "doc_id", ((F.col("k").cast("long") * 4096) + F.least("n_words", F.lit(4095))).alias("place"))
    at = F.struct("doc_id", "place")
    shared = every.groupBy("digest").agg(F.min(at).alias("low"), F.max(at).alias("high"))
    shared = shared.where(F.col("low") < F.col("high") if inside else F.col("low.doc_id") < F.col("high.doc_id"))
    is_low = (F.col("low") == at) if inside else (F.col("low.doc_id") == F.col("doc_id"))
    hit = every.join(shared, "digest").withColumn("mate", F.when(is_low, F.col("high")).otherwise(F.col("low")))
    k = F.shiftright("place", 12)
    hit = hit.select("doc_id", k.alias("k"), (F.col("place") % 4096).alias("n"), F.col("mate.doc_id").alias("partner"), (F.shiftright("mate.place", 12) - k).alias("delta"))
    run = hit.withColumn("run", F.col("k") - F.dense_rank().over(Window.partitionBy("doc_id").orderBy("k")))
    run = run.withColumn("in_run", F.sum("n").over(Window.partitionBy("doc_id", "run"))).where(F.col("in_run") >= SEED_WORDS)
    island = F.col("k") - F.dense_rank().over(Window.partitionBy("doc_id", "run", "partner", "delta").orderBy("k"))
    return run.withColumn("island", island).groupBy("doc_id", "run", "partner", "delta", "island").agg(F.min("k").alias("k0"), F.max("k").alias("k1")).drop("island")


def repeated_spans(docs: DataFrame, least_words: int = LEAST_WORDS, inside: bool = False) -> DataFrame:
    """(doc_id, start, stop, n_words, first_doc, is_first): spans in bytes that other documents share and that have
    at least ``least_words`` words; first_doc: the smallest id among the documents compared, itself included; is_first:
    this document is it. Spans of the same ``is_first`` that overlap are one. ``inside``: what one document alone
    repeats counts too."""
    found = common.stored_clean(candidates(docs, inside), "chunk-candidates")
    mark = lambda doc, k, bit: F.struct(F.col(doc).alias("doc_id"), (k * 4 + bit).alias("mark"))
    k0, k1, delta = F.col("k0"), F.col("k1"), F.col("delta")
    edges = found.select(
        "doc_id", "run", "partner",
        F.explode(F.array(F.struct((k0 * 4 + 1).alias("mark"), ((k0 + delta) * 4 + 1).alias("there")), F.struct((k1 * 4 + 2).alias("mark"), ((k1 + delta) * 4 + 2).alias("there")))).alias("e"),
    ).select("doc_id", "run", "partner", "e.mark", "e.there")
    wanted = found.select(F.explode(F.array(mark("doc_id", k0, 1), mark("doc_id", k1, 2), mark("partner", k0 + delta, 1), mark("partner", k1 + delta, 2))).alias("e")).select("e.*")
    asked = wanted.groupBy("doc_id").agg(F.sort_array(F.collect_set("mark")).alias("marks"))
    seen = common.stored_clean(contexts(docs, asked), "chunk-contexts")
    is_left = F.col("mark") % 2 == 1
    side = lambda x: F.when(is_left, F.col("before" if x == "text" else "n_before" if x == "n" else "start")).otherwise(F.col("after" if x == "text" else "n_after" if x == "n" else "stop"))
    seen = seen.select("doc_id", "mark", "digest", "words", side("text").alias("own"), side("n").alias("n_own"), side("edge").alias("edge"))
    there = seen.select(F.col("doc_id").alias("partner"), F.col("mark").alias("there"), F.col("digest").alias("digest_there"), F.col("own").alias("other"), F.col("n_own").alias("n_other"), F.col("edge").alias("edge_there"))
    both = edges.join(seen, ["doc_id", "mark"]).join(there, ["partner", "there"]).where("digest = digest_there")
    both = both.select("doc_id", "run", "partner", (F.col("edge") - F.col("edge_there")).alias("shift"), is_left.alias("is_left"), "edge", "words", "own", "n_own", "other", "n_other")
    ends = common.map_arrow(both, _stretched, "doc_id long, run long, partner long, shift long, is_left boolean, edge long, words long")
    left, right = F.col("is_left"), ~F.col("is_left")
    # stretches with one partner at one distance are one span, though chunks between them have another partner
    spans = ends.repartition("doc_id").groupBy("doc_id", "run", "partner", "shift").agg(
        F.min(F.when(left, F.col("edge"))).alias("start"), F.max(F.when(right, F.col("edge"))).alias("stop"),
        F.min(F.when(left, F.col("words"))).alias("w0"), F.max(F.when(right, F.col("words"))).alias("w1"),
    ).where("start < stop")
    # periodic text meets its partner at many distances, so spans of one partner that overlap are judged together
    spans = _united(spans, "doc_id", "partner").where(F.col("w1") - F.col("w0") >= least_words)
    spans = spans.withColumn("is_first", F.col("partner") >= F.col("doc_id")).withColumn("low", F.least("partner", "doc_id"))
    merged = _united(spans, "doc_id", "is_first", F.min("low").alias("first_doc"))
    return merged.select("doc_id", "start", "stop", (F.col("w1") - F.col("w0")).alias("n_words"), "first_doc", "is_first")


def _united(spans: DataFrame, *keys) -> DataFrame:
    """Spans of the same ``keys`` (names, then further aggregates) that overlap, as one."""
    names, more = [k for k in keys if isinstance(k, str)], [k for k in keys if not isinstance(k, str)]
    order = Window.partitionBy(*names).orderBy("start", "stop")
    reached = F.max("stop").over(order.rowsBetween(Window.unboundedPreceding, -1))
    spans = spans.withColumn("fresh", F.coalesce(F.col("start") >= reached, F.lit(True)).cast("int"))
    spans = spans.withColumn("group", F.sum("fresh").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return spans.groupBy(*names, "group").agg(F.min("start").alias("start"), F.max("stop").alias("stop"), F.min("w0").alias("w0"), F.max("w1").alias("w1"), *more).drop("group")


def drop_repeats(docs: DataFrame, least_words: int = LEAST_WORDS) -> DataFrame:
    """``docs`` with repeated spans cut out of their texts, except in the first document that holds them."""
    doc, cuts = common.free_name(docs, "_cut_doc"), common.free_name(docs, "_cuts")
    spans = repeated_spans(docs, least_words).where("not is_first").groupBy(F.col("doc_id").alias(doc)).agg(F.sort_array(F.collect_list(F.struct("start", "stop"))).alias(cuts))
    joined = docs.join(spans, docs["doc_id"].cast("long") == spans[doc], "left")
    raw = F.encode("text", "UTF-8")
    # what lies between the end of one cut and the start of the next stays
    edges = F.concat(F.array(F.struct(F.lit(0).cast("long").alias("start"), F.lit(0).cast("long").alias("stop"))), F.col(cuts))
    keep = F.transform(edges, lambda x, i: F.substring(raw, (x["stop"] + 1).cast("int"), (F.coalesce(F.get(edges, i + 1)["start"], F.length(raw)) - x["stop"]).cast("int")))
    text = F.when(F.col(cuts).isNull(), F.col("text")).otherwise(F.decode(F.unhex(F.array_join(F.transform(keep, F.hex), "")), "UTF-8"))
    return joined.select(*(text.alias(c) if c == "text" else docs[c] for c in docs.columns))
