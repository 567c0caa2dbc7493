"""Near-duplicate detection with min-max hashing.

A document is the set of its distinct shingles of ``shingle`` words. For each permutation both the smallest
and the largest hash are kept, so ``permutations`` evaluations give twice as many signature values, each equal
for two sets with the probability of their Jaccard similarity. Bands of ``rows`` values (never both values of
one permutation) propose candidates.

1. Documents with equal sets form classes; only one of each class goes on, so copies are never compared.
2. Classes that share a band meet. Those whose signatures agree in at least ``least`` of the values and whose
   sizes allow the threshold are joined, and only a spanning forest of these joins is kept. Its components
   hold every link that the bands and ``least`` admit.
3. Inside each such component all pairs are compared exactly on their full shingle sets (through an
   inverted list, not pair by pair); a spanning forest of the true links is kept, and its components are the
   result.

A bucket or component of many members is split into blocks, and each pair of blocks is a task of its own, so
that no task holds an unbounded group. With 40 permutations and 20 bands of 4, a pair at similarity 0.8 is
missed by all bands with probability 3e-5; agreement below ``least`` = 0.55 adds less than 1e-6.

Shingles are compared by 64-bit hashes. Defined cases: null or empty text has an empty set and is linked with
nothing; fewer words than a shingle form one shingle; the id is the identity of a document, so rows that share
an id and differ in text share their links; a null id is kept and linked with nothing.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common
from . import text as tx
from .components import UnionFind, connected_components

PERMUTATIONS, ROWS, LEAST = 40, 4, 0.55
#: Members of one block, and blocks at most before blocks grow, up to the last number.
BLOCK, BLOCKS, LARGEST = 128, 16, 8192


def shingles(data: np.ndarray, off: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text of a block, and where each text's begin."""
    w = tx.Words(data, off, "solid")
    total, size = len(w.hashes), w.counts()
    value, valid = np.zeros(total, np.uint64), np.zeros(total, bool)
    g = tx.gram_hashes(w.hashes, n)
    value[: len(g)] = g
    valid[: len(g)] = tx.rows_of(w.ptr, n)
    for k in range(1, n):
        at = w.ptr[:-1][size == k]
        if len(at):
            h = w.hashes[at]
            for j in range(1, k):
                h = h * np.uint64(0xC2B2AE3D27D4EB4F) + w.hashes[at + j]
            value[at], valid[at] = tx.mix(h) ^ np.uint64(k), True
    kept = np.concatenate([[0], np.cumsum(valid)])[w.ptr]
    flat = value[valid]
    parts = [np.unique(flat[a:b]) for a, b in zip(kept[:-1].tolist(), kept[1:].tolist())]
    return np.concatenate(parts) if parts else flat, np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)


def signatures(sets: np.ndarray, ptr: np.ndarray, permutations: int) -> np.ndarray:
    """(texts, 2 * permutations) values; first all minima, then all maxima. Empty sets get zeros."""
    size = np.diff(ptr)
    full = np.flatnonzero(size)
    out = np.zeros((len(size), 2 * permutations), np.uint32)
    if not len(full):
        return out
    rng = np.random.Generator(np.random.PCG64(41))
    keys = rng.integers(0, 1 << 63, (permutations, 2), dtype=np.uint64)
    begin = ptr[:-1][full]
    for i, (a, b) in enumerate(keys):
        x = (((sets ^ b) * (a * np.uint64(2) + np.uint64(1))) >> np.uint64(32)).astype(np.uint32)
        out[full, i] = np.minimum.reduceat(x, begin)
        out[full, permutations + i] = np.maximum.reduceat(x, begin)
    return out


def bands(sig: np.ndarray, rows: int) -> np.ndarray:
    """(texts, bands) keys."""
    n = sig.shape[1] // rows
    out = np.empty((len(sig), n), np.uint64)
    for b in range(n):
        h = np.full(len(sig), b + 1, np.uint64)
        for j in range(rows):
            h = h * np.uint64(0x9FB21C651E98DF25) + sig[:, b * rows + j]
            h = tx.mix(h)
        out[:, b] = h
    return out


def _binary(rows: np.ndarray) -> pa.Array:
    """Rows of equal width as binary values."""
    raw = np.ascontiguousarray(rows).view(np.uint8).reshape(len(rows), -1)
    off = np.arange(len(rows) + 1, dtype=np.int32) * raw.shape[1]
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, pa.py_buffer(off), pa.py_buffer(raw.tobytes())])


def _features(docs: DataFrame, shingle: int, permutations: int, rows: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(1)):
                sets, ptr = shingles(data, off, shingle)
                sig = signatures(sets, ptr, permutations)
                sums = []
                for salt in (0, 0x5851F42D4C957F2D):
                    s = np.concatenate([[0], np.cumsum(tx.mix(sets ^ np.uint64(salt)), dtype=np.uint64)]).astype(np.uint64)
                    sums.append((s[ptr[1:]] - s[ptr[:-1]]).view(np.int64))
                keys = bands(sig, rows).view(np.int64)
                n = keys.shape[1]
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1, dtype=np.int32) * n), pa.array(keys.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(np.diff(ptr)), *map(pa.array, sums), _binary(sig), lists], names=["doc_id", "n", "d1", "d2", "sig", "keys"])

    return common.map_arrow(docs, run, "doc_id long, n long, d1 long, d2 long, sig binary, keys array<long>")


def groups(batches: Iterator[pa.RecordBatch], by: int) -> Iterator[pa.Table]:
    """Rows that arrive sorted by the first ``by`` columns, as tables of whole groups (many in one table)."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        cut = b.num_rows
        while cut > 0 and all(b.column(i)[cut - 1].equals(b.column(i)[b.num_rows - 1]) for i in range(by)):
            cut -= 1
        if cut:
            yield pa.Table.from_batches([*held, b.slice(0, cut)])
            held = [b.slice(cut)]
        elif held and not all(held[0].column(i)[0].equals(b.column(i)[0]) for i in range(by)):
            yield pa.Table.from_batches(held)
            held = [b]
        else:
            held.append(b)
    if held:
        yield pa.Table.from_batches(held)


def split_groups(df: DataFrame, group: str, member: str, size: str) -> DataFrame:
    """Adds ``part`` (an array of pair-of-block numbers) exploded, and ``own``, the member's block. A group of
    up to BLOCK members is one task; a larger one is a task for each pair of blocks."""
    block = F.greatest(F.lit(BLOCK), F.least(F.lit(LARGEST), F.ceil(F.col(size) / BLOCKS)))
    n = F.greatest(F.ceil(F.col(size) / block), F.lit(1)).cast("int")
    df = df.withColumn("nb", n).withColumn("own", F.pmod(F.xxhash64(member, F.lit(7)), F.col("nb")).cast("int"))
    pair = F.transform(F.sequence(F.lit(0), F.col("nb") - 1), lambda j: F.least(j, F.col("own")) * 65536 + F.greatest(j, F.col("own")))
    return df.withColumn("part", F.explode(pair)).drop("nb")


def _pairs_task(link: Callable[[pa.Table], Iterator[tuple[int, int]]]):
    """Runs ``link`` on each (group, part) and yields edges between members."""

    def run(batches):
        for t in groups(batches, 2):
            key = t.column(0).to_numpy()
            part = t.column(1).to_numpy()
            cut = np.flatnonzero((key[1:] != key[:-1]) | (part[1:] != part[:-1])) + 1
            a, b = [], []
            node = t.column("c").to_numpy()
            t = t.combine_chunks()
            for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(key)]):
                if hi - lo > 1:
                    for x, y in link(t.slice(lo, hi - lo)):
                        a.append(node[lo + x])
                        b.append(node[lo + y])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["u", "v"])

    return run


def _crossing(own: np.ndarray, part: int) -> np.ndarray | None:
    """For a pair of different blocks, the rows of the first; None if all rows are compared with each other."""
    return np.flatnonzero(own == part // 65536) if part // 65536 != part % 65536 else None


def _alike(percent: int, least: float):
    """Links of rows whose signatures agree enough; a spanning forest of them."""

    def link(t: pa.Table):
        n, own = t["n"].to_numpy(), t["own"].to_numpy()
        rows = t.num_rows
        sig = np.stack([np.frombuffer(x, np.uint32) for x in t["sig"].to_pylist()])
        first = _crossing(own, t["part"][0].as_py())
        sets = UnionFind(rows)
        for i in range(rows) if first is None else first.tolist():
            js = np.arange(i + 1, rows) if first is None else np.flatnonzero(own != own[i])
            js = js[(np.minimum(n[js], n[i]) * 100 >= percent * np.maximum(n[js], n[i]))]
            if len(js):
                for j in js[(sig[js] == sig[i]).sum(1) >= least * sig.shape[1]].tolist():
                    if sets.join(i, j):
                        yield i, j

    return link


def _equal_enough(percent: int):
    """True links by the full sets; a spanning forest of them."""

    def link(t: pa.Table):
        own, rows = t["own"].to_numpy(), t.num_rows
        each = [np.frombuffer(x, np.uint64) for x in t["set"].to_pylist()]
        n = np.array([len(x) for x in each])
        flat, of = np.concatenate(each), np.repeat(np.arange(rows), n)
        order = np.argsort(flat, kind="stable")
        flat, of = flat[order], of[order]
        first = _crossing(own, t["part"][0].as_py())
        sets = UnionFind(rows)
        for i in range(rows) if first is None else first.tolist():
            lo, hi = np.searchsorted(flat, each[i], "left"), np.searchsorted(flat, each[i], "right")
            m = hi - lo
            at = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m) + np.repeat(lo, m)
            both = np.bincount(of[at], minlength=rows)
            ok = both * 100 >= percent * (n + n[i] - both)
            ok[: i + 1] &= first is not None
            if first is not None:
                ok &= own != own[i]
            for j in np.flatnonzero(ok).tolist():
                if sets.join(i, j):
                    yield i, j

    return link


def _tasks(df: DataFrame, group: str, link) -> DataFrame:
    dealt = df.repartition(common.partitions(df.sparkSession), group, "part").sortWithinPartitions(group, "part")
    return common.map_arrow(dealt, _pairs_task(link), "u long, v long").distinct()


def components(docs: DataFrame, shingle: int = 5, percent: int = 80, permutations: int = PERMUTATIONS, rows: int = ROWS, least: float = LEAST) -> DataFrame:
    """(doc_id, n_shingles, component_id) for each row of ``docs`` (doc_id, text); component_id is null where
    doc_id is."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    feats = common.stored(_features(docs, shingle, permutations, rows), "features")
    linked = feats.where("n > 0 and doc_id is not null")
    classes = linked.groupBy("d1", "d2").agg(F.min("doc_id").alias("c"))
    joined = linked.join(classes, ["d1", "d2"])
    # rows that share an id may differ in text: each class keeps a row of its own, under the same id
    reps = joined.where("doc_id = c").dropDuplicates(["d1", "d2"]).select("c", "n", "sig", "keys")
    reps = common.stored(reps, "classes")

    # 2: buckets of at least two classes
    keyed = reps.select("c", F.explode("keys").alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    met = keyed.join(shared, "key").join(reps.select("c", "n", "sig"), "c")
    cols = ("key", "part", "own", "c", "n", "sig")
    near = _tasks(split_groups(met, "key", "c", "size").select(*cols), "key", _alike(percent, least))
    clusters = connected_components(near)

    # 3: exact links inside each cluster
    size = clusters.groupBy("component").agg(F.count("*").alias("size"))
    sized = common.stored(clusters.join(size, "component"), "clusters")

    def sets(batches):
        for batch in batches:
            for lo, hi, data, off in tx.blocks(batch.column(3)):
                s, ptr = shingles(data, off, shingle)
                raw = pa.Array.from_buffers(pa.large_binary(), hi - lo, [None, pa.py_buffer((ptr * 8).astype(np.int64)), pa.py_buffer(s.tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(lo, hi - lo) for i in range(3)), raw], names=["component", "c", "size", "set"])

    # always by sort and merge, so that small and large inputs take the same way
    texts = docs.join(sized.withColumnRenamed("node", "c").hint("merge"), F.col("doc_id") == F.col("c")).select("component", "c", "size", "text")
    full = common.map_arrow(texts, sets, "component long, c long, size long, set binary").where("length(set) > 0")
    cols = ("component", "part", "own", "c", "set")
    links = _tasks(split_groups(full, "component", "c", "size").select(*cols), "component", _equal_enough(percent))
    final = connected_components(links).withColumnRenamed("component", "root")
    of_class = classes.join(final, F.col("c") == F.col("node"), "left").select("d1", "d2", F.coalesce("root", "c").alias("component_id"))
    alone = feats.where("not (n > 0 and doc_id is not null)").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return linked.join(of_class, ["d1", "d2"]).select("doc_id", F.col("n").alias("n_shingles"), "component_id").unionByName(alone)


def is_kept(doc_id: Column, component_id: Column) -> Column:
    return F.coalesce(doc_id == component_id, F.lit(True))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """One document of each component (that with the smallest id) with its own columns; of rows that share an
    id, the first by text stays."""
    found = components(docs, **options)
    out = common.stored(found.where(~is_kept(F.col("doc_id"), F.col("component_id"))).select(F.col("doc_id").alias("_gone")).distinct(), "gone")
    kept = docs.join(out.hint("merge"), docs["doc_id"].cast("long") == out["_gone"], "left_anti")
    again = docs.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("_again"))
    again = common.stored(again, "again")
    if again.isEmpty():
        return kept
    from pyspark.sql import Window

    row = common.free_name(docs, "_row")
    many = kept.join(again, kept["doc_id"] == again["_again"], "left_semi").withColumn(row, F.row_number().over(Window.partitionBy("doc_id").orderBy(F.xxhash64("text")))).where(F.col(row) == 1).drop(row)
    return kept.join(again, kept["doc_id"] == again["_again"], "left_anti").unionByName(many)


def report(docs: DataFrame) -> DataFrame:
    """One row for each document row, with shingles of four words."""
    found = components(docs.select("doc_id", "text"), shingle=4)
    return found.withColumn("kept", is_kept(F.col("doc_id"), F.col("component_id")))
