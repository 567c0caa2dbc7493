"""Token ids in training order: fixed-stride binary shards.

Documents are tokenised with a public byte-level BPE vocabulary and cut into sequences of ``length`` ids (an
end-of-text id follows each document; the last sequence is padded). Sequences are numbered in the order of the
input files; a keyed Feistel permutation with cycle walking maps the number to a global slot, so the training
order is a bijection that any task can compute alone, forwards and backwards. Shards hold ``per_shard``
consecutive slots each; records have one size, so slot s lies in shard s // per_shard at a known byte, and
reading can resume anywhere.

Numbering needs how many sequences each file block holds: a first pass tokenises and counts, the second one
starts each block at the summed counts before it. Ids are looked up for whole pieces (cut at single white-space
characters, where the vocabulary's own splitting rule cuts too), so two passes cost little, while ids
kept between them would take as much disk again as the shards. Texts are not shuffled, only the finished records
are: each task gets one range of slots and writes whole shards in order.

Record: slot (8 bytes), doc_id (8), sequence number (4), ids used (4), 1 if the id is not null (1), ``length`` ids
(2 each), a line end; integers are little-endian.

Defined cases: null or empty text gives one sequence with the end id alone; repeated rows get slots of their
own; an empty table writes no shards.
"""

from __future__ import annotations

import base64

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from . import text as tx

TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
END = 50256


def feistel(x: np.ndarray, n: int, key: int, inverse: bool = False, rounds: int = 4) -> np.ndarray:
    """A keyed permutation of 0..n-1. Values that fall outside are walked along their cycle until inside."""
    half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
    mask = np.uint64((1 << half) - 1)
    keys = np.random.Generator(np.random.PCG64([key, n])).integers(0, 1 << 63, rounds, dtype=np.uint64)

    def once(v: np.ndarray) -> np.ndarray:
        a, b = v >> np.uint64(half), v & mask
        for k in keys[::-1] if inverse else keys:
            if inverse:
                a, b = b ^ (tx.mix(a ^ k) & mask), a
            else:
                a, b = b, a ^ (tx.mix(b ^ k) & mask)
        return (a << np.uint64(half)) | b

    out = once(np.asarray(x, np.uint64))
    while len(at := np.flatnonzero(out >= np.uint64(n))):
        out[at] = once(out[at])
    return out.astype(np.int64)


def read_ranks(path: str) -> bytes:
    """The rank file of a vocabulary, read by the driver; executors get its bytes."""
    with open(path, "rb") as f:
        return f.read()


class Tokenizer:
    """Ids of texts by a byte-level BPE vocabulary. Pieces of text are looked up by their hashes in a table of a
    fixed size; those it doesn't hold are encoded together."""

    #: Places of the table of pieces, and ids it holds at most before it starts anew (14 bytes and 2 bytes each).
    SLOTS, POOL = 1 << 20, 1 << 21

    def __init__(self, ranks: bytes):
        import tiktoken

        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.splitlines())}
        # Fixed value: the public splitting pattern of this vocabulary.
        pattern = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self.enc = tiktoken.Encoding("bpe", pat_str=pattern, mergeable_ranks=table, special_tokens={})
        self.width = np.zeros(max(table.values(), default=0) + 1, np.int64)
        self.width[list(table.values())] = list(map(len, table))
        self.forget()

    @classmethod
    def shared(cls, held: dict) -> Tokenizer:
        """The tokenizer of a broadcast ``{"ranks": bytes}``, kept there: the tasks of one worker share it, and it goes
        when the broadcast does."""
        if "tokenizer" not in held:
            held["tokenizer"] = cls(held["ranks"])
        return held["tokenizer"]

    def forget(self) -> None:
        self.keys = np.zeros(self.SLOTS, np.uint64)
        self.start, self.size = np.zeros(self.SLOTS, np.int32), np.zeros(self.SLOTS, np.uint16)
        self.pool, self.used = np.zeros(1 << 16, np.uint16), 0

    def one(self, raw: bytes) -> np.ndarray:
        return np.array(self.enc.encode_ordinary(raw.decode("utf-8", "replace")), np.uint16)

    def _together(self, data: np.ndarray, begin: np.ndarray, end: np.ndarray, joint: bytes) -> list[np.ndarray] | None:
        """Ids of pieces that the splitting pattern separates when ``joint`` stands between them."""
        size = end - begin + len(joint)
        stop = np.cumsum(size)
        text = np.full(int(stop[-1]), 10, np.uint8)
        n = end - begin
        at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        text[at + np.repeat(stop - size, n)] = data[at + np.repeat(begin, n)]
        try:
            ids = self.enc.encode_to_numpy(text.tobytes().decode("utf-8"), disallowed_special=())
        except UnicodeDecodeError:
            return None
        edge = np.cumsum(self.width[ids])
        lo, hi = np.searchsorted(edge, stop - size, "right"), np.searchsorted(edge, stop - len(joint), "right")
        if (edge[hi - 1] != stop - len(joint)).any() or (edge[lo[1:] - 1] != (stop - size)[1:]).any():
            return None
        ids = ids.astype(np.uint16)
        return [ids[a:b] for a, b in zip(lo.tolist(), hi.tolist())]

    def _encode(self, data: np.ndarray, begin: np.ndarray, end: np.ndarray, solid: np.ndarray) -> list[np.ndarray]:
        """Ids of each piece."""
        out: list = [None] * len(begin)
        plain = solid[data[end - 1]]
        spaced = plain & (data[begin] == 32) & (end - begin > 1) & solid[data[np.minimum(begin + 1, len(data) - 1)]]
        for chosen, joint in ((spaced, b""), (plain & solid[data[begin]], b"\n")):
            at = np.flatnonzero(chosen)
            if len(at):
                for i, ids in zip(at.tolist(), self._together(data, begin[at], end[at], joint) or ()):
                    out[i] = ids
        return [self.one(data[a:b].tobytes()) if x is None else x for x, a, b in zip(out, begin.tolist(), end.tolist())]

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a block of texts, and where each text's begin."""
        if not len(data):
            return np.zeros(0, np.uint16), np.zeros(len(off), np.int64)
        solid = tx._luts()["solid"]
        cuts = _cuts(data, off, ~solid[data])
        ends = np.concatenate([cuts[1:], [len(data)]])
        keys = tx.hash_spans(data, cuts, ends, lower=False)
        slot = (keys & np.uint64(self.SLOTS - 1)).astype(np.int32)
        base, m = self.start[slot], self.size[slot].astype(np.int32)
        miss = np.flatnonzero(self.keys[slot] != keys)
        if len(miss):
            new, first, which = np.unique(keys[miss], return_index=True, return_inverse=True)
            first = miss[first]
            fresh = self._encode(data, cuts[first], ends[first], solid)
            n = np.array([len(x) for x in fresh], np.int32)
            flat = np.concatenate(fresh)
            if self.used + len(flat) > len(self.pool):
                self.pool = np.concatenate([self.pool[: self.used], np.zeros(max(len(flat), self.used), np.uint16)])
            self.pool[self.used : self.used + len(flat)] = flat
            at = (self.used + np.cumsum(n) - n).astype(np.int32)
            base[miss], m[miss] = at[which], n[which]
            self.used += len(flat)
            known = n < 1 << 16
            place = slot[first][known]
            self.keys[place], self.start[place], self.size[place] = new[known], at[known], n[known]
            # of pieces that share a place, the last one stays with its own values
        total = np.cumsum(m, dtype=np.int64)
        out = self.pool[np.arange(total[-1]) + np.repeat(base - (total - m), m)]
        if self.used > self.POOL:
            self.forget()
        return out, np.concatenate([[0], total])[np.searchsorted(cuts, off)]


def _cuts(data: np.ndarray, off: np.ndarray, space: np.ndarray) -> np.ndarray:
    """Where pieces begin: at single white-space characters, where the splitting pattern cuts too, and at texts."""
    n = len(data)
    lone = np.zeros(n, bool)
    lone[1:-1] = space[1:-1] & ~space[:-2] & ~space[2:]
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    lone &= ~(edge[:-1] | edge[1:])
    at = np.flatnonzero(lone)
    # white space beyond ASCII forms one run with the white space beside it
    wide = at[(data[at - 1] >= 128) | (data[at + 1] >= 128)]
    if len(wide):
        beside = np.zeros(len(wide), bool)
        for first in (wide - 2, wide - 3, wide + 1):
            ok = (first >= 0) & (first + 2 < n)
            a, b, c = (data[np.where(ok, first, 0) + j] for j in range(3))
            two = (a == 0xC2) & ((b == 0x85) | (b == 0xA0))
            three = (a == 0xE1) & (b == 0x9A) & (c == 0x80) | (a == 0xE3) & (b == 0x80) & (c == 0x80)
            three |= (a == 0xE2) & ((b == 0x80) & ((c <= 0x8A) | (c == 0xA8) | (c == 0xA9) | (c == 0xAF)) | (b == 0x81) & (c == 0x9F))
            beside |= ok & (two | three)
        # (a text's end may cut a two-byte one short of a third byte)
        beside |= wide + 3 >= n
        at = np.setdiff1d(at, wide[beside], assume_unique=True)
    mark = np.zeros(n + 1, bool)
    mark[off[:-1][np.diff(off) > 0]] = True
    mark[at] = True
    mark[at[data[at] != 32] + 1] = True
    return np.flatnonzero(mark[:n])


def _located(docs: DataFrame) -> DataFrame:
    """(doc_id, text, path, block, place), rows in file order; place: a number for path and block. Anything but a
    plain scan of files is stored first."""
    for d in (docs, None):
        d = common.stored(docs.select("doc_id", "text"), "sequences-input") if d is None else d
        try:
            meta = d.metadataColumn("_metadata")
            path, block = meta["file_path"], meta["file_block_start"]
            return d.select(F.col("doc_id").cast("long").alias("doc_id"), "text", path.alias("path"), block.alias("block"), F.xxhash64(path, block).alias("place"))
        except AnalysisException:
            continue
    raise ValueError("documents can't be read back from files")


def record_bytes(length: int) -> int:
    return 25 + 2 * length + 1


#: What stands in front of a record's ids; ``known`` is 0 where the document's id is null.
HEAD = np.dtype([("slot", "<i8"), ("doc", "<i8"), ("seq", "<i4"), ("used", "<i4"), ("known", "u1")])
#: Bytes of shards that one task writes, about.
TASK_BYTES = 256 << 20


def materialise(docs: DataFrame, path: str, length: int = 512, per_shard: int = 4096, key: int = 2024, tokenizer: str = TOKENIZER) -> int:
    """Writes the shards of ``docs`` (doc_id, text) below ``path``; returns the number of sequences."""
    rows, spark = _located(docs), docs.sparkSession
    vocabulary = spark.sparkContext.broadcast({"ranks": read_ranks(tokenizer)})

    def count(batches):
        tok = Tokenizer.shared(vocabulary.value)
        for batch in batches:
            n = [-(-(np.diff(tok.encode(data, off)[1]) + 1) // length) for _, _, data, off in tx.blocks(batch.column(0))]
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(2), batch.column(3), pa.array(np.concatenate(n) if n else np.zeros(0), pa.int64())], names=["path", "block", "place", "n"])

    counts = common.map_arrow(rows.select("text", "path", "block", "place"), count, "path string, block long, place long, n long").groupBy("path", "block", "place").agg(F.sum("n").alias("n"))
    # one place and one number for each block that Spark reads as a unit
    counts = counts.orderBy("path", "block").select("place", "n").toArrow()
    n_of, places = counts["n"].to_numpy(), counts["place"].to_numpy()
    total = int(n_of.sum())
    if not total:
        return 0
    order = np.argsort(places)
    if (np.diff(places[order]) == 0).any():
        raise ValueError("two file blocks share a number")
    held = spark.sparkContext.broadcast((places[order], (np.cumsum(n_of) - n_of)[order]))
    n_shards = -(-total // per_shard)
    n_tasks = max(1, min(n_shards, max(common.partitions(spark), total * record_bytes(length) // TASK_BYTES)))

    def records(batches):
        tok, (known, starts) = Tokenizer.shared(vocabulary.value), held.value
        done: dict[int, int] = {}
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(1)):
                ids, ptr = tok.encode(data, off)
                size = np.diff(ptr)
                n = -(-(size + 1) // length)
                doc = np.repeat(np.arange(hi - lo), n)
                first = np.cumsum(n) - n
                seq = np.arange(len(doc)) - np.repeat(first, n)
                place = batch.column(2).slice(lo, hi - lo).to_numpy()
                number = np.empty(hi - lo, np.int64)
                cut = [0, *(np.flatnonzero(np.diff(place)) + 1).tolist(), len(place)]
                for a, b in zip(cut, cut[1:]):  # rows of one file block
                    p = int(place[a])
                    k = done.get(p, int(starts[np.searchsorted(known, p)]))
                    number[a:b] = k + first[a:b] - first[a]
                    done[p] = k + int(n[a:b].sum())
                slot = feistel(number[doc] + seq, total, key)
                names = batch.column(0).slice(lo, hi - lo)
                width = record_bytes(length) - 1
                whole = np.zeros((len(doc), width), np.uint8)
                head = np.zeros(len(doc), HEAD)
                head["slot"], head["seq"], head["used"] = slot, seq, np.minimum(size[doc] + 1 - seq * length, length)
                head["doc"], head["known"] = names.fill_null(0).to_numpy()[doc], names.is_valid().to_numpy(zero_copy_only=False)[doc]
                whole[:, : HEAD.itemsize] = head.view(np.uint8).reshape(len(doc), HEAD.itemsize)
                # ids of a text fill its rows one after the other
                body = np.full((len(doc), length), END, np.uint16)
                body.reshape(-1)[np.arange(len(ids)) + np.repeat(first * length - ptr[:-1], size)] = ids
                whole[:, HEAD.itemsize :] = body.view(np.uint8)
                payload = pa.Array.from_buffers(pa.binary(), len(doc), [None, pa.py_buffer(np.arange(len(doc) + 1, dtype=np.int32) * width), pa.py_buffer(whole)])
                shard = slot // per_shard
                yield pa.RecordBatch.from_arrays([pa.array((shard * n_tasks // n_shards).astype(np.int32)), pa.array(shard), pa.array(slot), payload], names=["task", "shard", "slot", "record"])

    made = common.map_arrow(rows.select("doc_id", "text", "place"), records, "task int, shard long, slot long, record binary")
    # each task gets one range of slots: whole shards, in order
    dealt = made.repartitionById(n_tasks, F.col("task")).sortWithinPartitions("shard", "slot")
    dealt.select("shard", F.col("record").cast("string").alias("value")).write.option("lineSep", "\n").partitionBy("shard").text(path)
    vocabulary.unpersist()
    held.unpersist()
    return total


def read_shards(spark: SparkSession, path: str, length: int = 512, shards: str = "*", checksum: bool = False) -> DataFrame:
    """(slot, doc_id, seq_no, n_tokens, ids) of all shards, or of those whose numbers match a glob; with
    ``checksum`` ids_crc32 instead of the ids."""

    def parse(records):
        import struct
        from zlib import crc32

        head = struct.Struct("<qqiiB")
        for r in records:
            slot, doc, seq, used, known = head.unpack_from(r)
            ids = bytes(r[head.size : head.size + 2 * used])
            yield slot, doc if known else None, seq, used, crc32(ids) if checksum else ids

    raw = spark.sparkContext.binaryRecords(f"{path}/shard={shards}", record_bytes(length)).mapPartitions(parse)
    schema = T.StructType.fromDDL(f"slot long, doc_id long, seq_no int, n_tokens int, {'ids_crc32 long' if checksum else 'ids binary'}")
    return spark.createDataFrame(raw, schema, verifySchema=False)


def decode(ids: bytes, tokenizer: str = TOKENIZER) -> bytes:
    """The text's bytes of little-endian ids; the end id stands for nothing."""
    return Tokenizer(read_ranks(tokenizer)).enc.decode_bytes([i for i in np.frombuffer(ids, "<u2").tolist() if i != END])


def report(docs: DataFrame, length: int = 512, per_shard: int = 4096) -> DataFrame:
    """Writes the shards and reads them back: where each sequence lies, how long it is, and a checksum."""
    spark = docs.sparkSession
    path = common.scratch(spark, "shards")
    if not materialise(docs, path, length, per_shard):
        return spark.createDataFrame([], "doc_id long, seq_no int, slot long, shard long, byte_offset long, n_tokens int, ids_crc32 long")
    got = read_shards(spark, path, length, checksum=True)
    place = F.pmod(F.col("slot"), F.lit(per_shard)) * record_bytes(length)
    return got.select("doc_id", "seq_no", "slot", F.floor(F.col("slot") / per_shard).alias("shard"), place.alias("byte_offset"), "n_tokens", "ids_crc32")
