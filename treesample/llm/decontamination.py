"""Benchmark decontamination by winnowing.

A shared span of ``window`` words (13) holds ``window - gram + 1`` consecutive k-grams; both sides keep the
k-grams whose hash is the smallest of such a run, so each shared span has a kept k-gram in common. The kept
k-grams of the benchmark form an index; the kept k-grams of documents are looked up in it, and each hit is
extended word by word on both sides until the shared run ends or a whole window is certain. Items of fewer
words than a window are windows themselves; for them the run has one k-gram (k = the item's length).

The benchmark index is sent to the executors in blocks of at most ``block_bytes`` of benchmark text: the size
is measured first, and beyond one block the documents go through one pass for each block. Documents are never
shuffled. Words are compared by 64-bit hashes.

Defined cases: null or empty text has no words and no hits; an item without words or an empty benchmark hits
nothing; an item whose id is null marks words but is not listed; repeated items count once; repeated
documents are judged one by one; other columns pass through unchanged.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from . import text as tx

RESULT = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("n_hit", T.LongType()),
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("stop", T.LongType())]))),
    ]
)


def _sliding(a: np.ndarray, width: int, best) -> np.ndarray:
    """best (np.minimum or np.maximum) over each run of ``width`` values."""
    size = 1
    while 2 * size <= width:
        a = best(a[:-size], a[size:])
        size *= 2
    rest = width - size
    return best(a[: len(a) - rest], a[rest:]) if rest else a


def winnow(grams: np.ndarray, whole: np.ndarray, run: int) -> np.ndarray:
    """True at k-grams that are the smallest of some run of ``run`` k-grams; whole: where a run may begin.
    All ties are kept, so equal spans keep equal places."""
    n = len(grams)
    if n < run:
        return np.zeros(n, bool)
    low = np.where(whole, _sliding(grams, run, np.minimum), np.uint64(0))
    padded = np.zeros(n + run - 1, np.uint64)
    padded[run - 1 : run - 1 + len(low)] = low
    return (_sliding(padded, run, np.maximum) == grams) & (grams != 0)


class Index:
    """Kept k-grams of benchmark items, with the items' word hashes for the extension."""

    def __init__(self, ids: list, texts: list, window: int, gram: int):
        self.window, self.gram, self.ids = window, gram, ids
        hashes, bounds = [], [0]
        for _, _, data, off in tx.blocks(pa.array(texts, pa.large_string())):
            w = tx.Words(data, off, "alnum")
            hashes.append(w.hashes)
            bounds.extend((w.ptr[1:] + bounds[-1]).tolist())
        self.words = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        self.bounds = np.array(bounds)
        size = np.diff(self.bounds)
        self.item = np.repeat(np.arange(len(size)), size)
        g = tx.gram_hashes(self.words, gram)
        kept = np.flatnonzero(winnow(g, tx.rows_of(self.bounds, window), window - gram + 1))
        order = np.argsort(g[kept], kind="stable")
        self.at, self.keys = kept[order], g[kept][order]
        self.short = {}
        for n in np.unique(size[(size > 0) & (size < window)]).tolist():
            rows = np.flatnonzero(size == n)
            h = tx.gram_hashes(self.words, n)[self.bounds[:-1][rows]]
            o = np.argsort(h, kind="stable")
            self.short[n] = (h[o], rows[o])
        self.gate = np.zeros(1 << 16, bool)
        self.gate[(self.keys & np.uint64(0xFFFF)).astype(np.int64)] = True


def _pairs(found: np.ndarray, keys: np.ndarray, most: int = 1 << 18):
    """(index into found, index into keys) of all equal values, about ``most`` pairs at a time; keys are sorted."""
    lo, hi = np.searchsorted(keys, found, "left"), np.searchsorted(keys, found, "right")
    some = np.flatnonzero(hi > lo)
    lo, n = lo[some], (hi - lo)[some]
    total = np.cumsum(n)
    a = 0
    while a < len(some):
        b = max(a + 1, int(np.searchsorted(total, total[a] - n[a] + most, "right")))
        k = n[a:b]
        yield np.repeat(some[a:b], k), np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k) + np.repeat(lo[a:b], k)
        a = b


def find_spans(w: tx.Words, index: Index) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(begin, end, item) of shared runs in a block of documents."""
    h, doc = w.hashes, None
    out = []
    g = tx.gram_hashes(h, index.gram)
    kept = winnow(g, tx.rows_of(w.ptr, index.window), index.window - index.gram + 1) if len(h) >= index.window and len(index.keys) else np.zeros(0, bool)
    at = np.flatnonzero(kept)
    at = at[index.gate[(g[at] & np.uint64(0xFFFF)).astype(np.int64)]]
    if len(at):
        doc = w.doc_of()
        for a, b in _pairs(g[at], index.keys):
            out.append(_extend(h, w.ptr, doc, at[a], index.at[b], index))
    for n, (keys, rows) in index.short.items():
        g = tx.gram_hashes(h, n)
        ok = np.flatnonzero(tx.rows_of(w.ptr, n))
        ok = ok[np.isin(g[ok], keys)]
        for a, b in _pairs(g[ok], keys):
            out.append((ok[a], ok[a] + n, rows[b]))
    if not out:
        z = np.zeros(0, np.int64)
        return z, z, z
    return tuple(np.concatenate([x[i] for x in out]) for i in range(3))


def _extend(h, ptr, doc, p, q, index: Index):
    """Grow each hit (document word p, item word q) on both sides, at most to the edge of a window."""
    k, reach = index.gram, index.window - index.gram
    item = index.item[q]
    low, high = ptr[doc[p]], ptr[doc[p] + 1]
    ilow, ihigh = index.bounds[item], index.bounds[item + 1]
    same = np.ones(len(p), bool)
    for j in range(k):
        same &= h[p + j] == index.words[q + j]
    left, right = np.zeros(len(p), np.int64), np.zeros(len(p), np.int64)
    live = same.copy()
    for j in range(1, reach + 1):
        live &= (p - j >= low) & (q - j >= ilow)
        live &= h[np.maximum(p - j, 0)] == index.words[np.maximum(q - j, 0)]
        left += live
    live = same.copy()
    for j in range(k, k + reach):
        live &= (p + j < high) & (q + j < ihigh)
        live &= h[np.minimum(p + j, len(h) - 1)] == index.words[np.minimum(q + j, len(index.words) - 1)]
        right += live
    ok = same & (left + k + right >= index.window)
    return (p - left)[ok], (p + k + right)[ok], item[ok]


def _scan(batch: pa.RecordBatch, text_at: int, prior_at: int | None, index: Index) -> pa.StructArray:
    n_words, n_hit, items, spans = [], [], [], []
    prior = batch.column(prior_at) if prior_at is not None else None
    for lo, hi, data, off in tx.blocks(batch.column(text_at)):
        w = tx.Words(data, off, "alnum")
        begin, end, item = find_spans(w, index)
        mark = np.zeros(len(w.hashes) + 1, np.int64)
        np.add.at(mark, begin, 1)
        np.add.at(mark, end, -1)
        doc = np.searchsorted(w.ptr, begin, "right") - 1
        names: dict[int, set] = {}
        for d, i in set(zip(doc.tolist(), item.tolist())):
            if index.ids[i] is not None:
                names.setdefault(d, set()).add(index.ids[i])
        if prior is not None:
            for d in range(lo, hi):
                old = prior[d].as_py()
                names.setdefault(d - lo, set()).update(old["items"])
                for s in old["spans"]:
                    mark[w.ptr[d - lo] + s["start"]] += 1
                    mark[w.ptr[d - lo] + s["stop"]] -= 1
        hit = np.cumsum(mark)[:-1] > 0
        total = np.concatenate([[0], np.cumsum(hit)])
        n_words.append(w.counts())
        n_hit.append(total[w.ptr[1:]] - total[w.ptr[:-1]])
        # maximal runs of hit words, cut at the ends of texts
        cut = np.zeros(len(hit) + 1, bool)
        cut[w.ptr] = True
        pad = np.concatenate([[False], hit, [False]])
        s = np.flatnonzero(pad[1:-1] & (~pad[:-2] | cut[:-1]))
        e = np.flatnonzero(pad[1:-1] & (~pad[2:] | cut[1:])) + 1
        row = np.searchsorted(w.ptr, s, "right") - 1
        base = w.ptr[row]
        at = np.searchsorted(row, np.arange(hi - lo + 1))
        sl, el = (s - base).tolist(), (e - base).tolist()
        for d in range(hi - lo):
            items.append(sorted(names.get(d, ())))
            spans.append([{"start": sl[k], "stop": el[k]} for k in range(at[d], at[d + 1])])
    cat = lambda x: pa.array(np.concatenate(x) if x else np.zeros(0), pa.int64())
    span_type = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))
    return pa.StructArray.from_arrays([cat(n_words), cat(n_hit), pa.array(items, pa.list_(pa.string())), pa.array(spans, span_type)], names=["n_words", "n_hit", "items", "spans"])


def find_contamination(docs: DataFrame, benchmark: DataFrame, result: str = "contamination", text: str = "text", window: int = 13, gram: int = 5, block_bytes: int = 64 << 20) -> DataFrame:
    """``docs`` with one more column, a struct: n_words, n_hit, items (ids as strings), spans (runs of hit words)."""
    spark = docs.sparkSession
    bench = benchmark.select(F.col("item_id").cast("string").alias("id"), F.col("text").alias("text")).where("text is not null").distinct()
    total = bench.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_blocks = max(1, -(-total // block_bytes))
    name = common.free_name(docs, result)
    df, prior = docs, None
    for b in range(n_blocks):
        part = bench if n_blocks == 1 else bench.where(F.pmod(F.xxhash64("id", "text"), F.lit(n_blocks)) == b)
        rows = sorted(part.collect(), key=lambda r: (r.id is not None, r.id, r.text))
        index = common.send(spark, Index([r.id for r in rows], [r.text for r in rows], window, gram))
        cols = [c for c in df.columns if c != name]
        text_at, prior_at = [c.lower() for c in cols].index(text.lower()), len(cols) if prior else None
        schema = T.StructType([*(df.schema[c] for c in cols), T.StructField(name, RESULT)])

        def run(batches, index=index, text_at=text_at, prior_at=prior_at, n=len(cols), names=[*cols, name]):
            for batch in batches:
                out = _scan(batch, text_at, prior_at, common.received(index))
                yield pa.RecordBatch.from_arrays([*batch.columns[:n], out], names=names)

        df, prior = common.map_arrow(df, run, schema), True
        if b + 1 < n_blocks:
            df = common.stored(df, "decontamination")
    return df


def is_contaminated(n_words: Column, n_hit: Column) -> Column:
    """At least one word in twenty is hit."""
    return (n_hit > 0) & (n_hit * 20 >= n_words)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents that are not contaminated, with their own columns."""
    found = find_contamination(docs, benchmark, **options)
    c = found.columns[-1]
    return found.where(~is_contaminated(F.col(f"`{c}`.n_words"), F.col(f"`{c}`.n_hit"))).drop(c)


def report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row for each document: counts, number of items and a digest of their ids."""
    found = find_contamination(docs.select("doc_id", "text"), benchmark)
    c = lambda x: F.col(f"contamination.{x}")
    return found.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        c("n_words").alias("n_words"),
        c("n_hit").alias("n_hit"),
        F.size(c("items")).cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort(c("items")), ","), 256).alias("items_sha256"),
        is_contaminated(c("n_words"), c("n_hit")).alias("contaminated"),
    )
