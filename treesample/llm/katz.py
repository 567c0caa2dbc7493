"""Scoring with a Katz back-off trigram model over words.

Training documents give exact counts of all words, pairs and triples. All counts are discounted: those up to ``CUT`` by
Good-Turing as Katz scales it, larger ones by what Good-Turing gives where counts follow Zipf's law. What this frees
from a history goes to its unseen successors in proportion to the next shorter model, down to single words, and the
back-off weights normalise every history exactly. The first word of a text has the start of the text alone as history.

The counts live in partitioned tables. A partition holds all triples with some middle words, with the documents that
hold them; so the triples' counts, the counts of the pairs that the middle words begin, and both kinds of histories
are at hand together. Triples of very frequent middle words are dealt by the pair instead (each such word has more
than half a partition's tokens, so there are few), and the histories they end meet in a second step. A history's own
count is that of a pair, which its partition adds for the word behind it. Triples are never shuffled row by row:
each stretch of documents sorts them and sends each partition one compressed block.

A second step answers what partitions ask each other: the counts of single words, the word mass behind a history,
and shares of histories with very frequent middle words. It is evaluated for unseen triples only.

The ``vocabulary`` most frequent words have numbers and counts that all executors hold (a bounded table, for speed
only); all other words go by their 64-bit hash. The size of that table changes no result.

Defined cases: null or empty text is the end token alone; without training documents every word is unseen; rows
that share an id are scored one by one; ids may be null (they then count as training documents); equal texts get
equal scores; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from . import text as tx
from .training_order import _located

CUT = 5
#: Words whose counts executors hold.
VOCABULARY = 1 << 17
#: Tokens of one partition, about.
PART_TOKENS = 1 << 20
#: Bytes of text, documents and triples that are sorted together, at most (a longer text is cut into several blocks).
SORTED_BYTES, SORTED_DOCS, SORTED = 6 << 20, 60_000, 1 << 20
LOW = (1 << 32) - 1
_MADE = "part int, kind string, bid long, first long, n array<double>, x array<binary>"


def pack(a: np.ndarray) -> bytes:
    """Compressed by planes of bytes."""
    a = np.ascontiguousarray(a)
    planes = a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.tobytes() if a.dtype.itemsize > 1 else a.tobytes()
    return a.dtype.str.encode() + len(a).to_bytes(8, "little") + pa.compress(planes, codec="zstd", asbytes=True)


def unpack(b: bytes) -> np.ndarray:
    kind, n = np.dtype(b[:3].decode()), int.from_bytes(b[3:11], "little")
    planes = np.frombuffer(pa.decompress(b[11:], n * kind.itemsize, codec="zstd"), np.uint8)
    return np.ascontiguousarray(planes.reshape(kind.itemsize, n).T).view(kind).reshape(n)


def discounts(n: list[int]) -> np.ndarray:
    """Factors for counts 0..CUT (0 unused) from the numbers of n-grams with counts 1..CUT + 1, by Good-Turing as Katz
    scales it; where that is not between 0 and 1, half a count is taken off instead."""
    out = np.ones(CUT + 1)
    a = (CUT + 1) * n[CUT] / n[0] if n[0] else 1.0
    for r in range(1, CUT + 1):
        d = ((r + 1) * n[r] / n[r - 1] / r - a) / (1 - a) if n[r - 1] and a < 1 else 0.0
        out[r] = d if 0 < d < 1 else (r - 0.5) / r
    return out


def tail(c: np.ndarray) -> np.ndarray:
    """The factor of counts above CUT: (r + 1) N(r + 1) / (r N(r)) with N(r) as 1 / (r (r + 1))."""
    return (c + 1.0) / (c + 2.0)


def factor(c: np.ndarray, d: np.ndarray) -> np.ndarray:
    return np.where(c > CUT, tail(c), d[np.minimum(c, CUT)])


class Vocabulary:
    """Numbers: 0..size-1 by hash order, then the end and the start of a text. Other words have numbers of their own
    in each block and partition, from ``numbered`` on."""

    def __init__(self, words: np.ndarray, counts: np.ndarray, docs: int, tokens: int):
        self.words, size = words, len(words)
        self.end, self.start, self.numbered = size, size + 1, size + 2
        self.names = np.concatenate([words, np.array([1, 2], np.uint64)])
        #: how often a word occurs as a token, and how often as a history
        self.count = np.concatenate([counts, [docs, 0]]).astype(np.float64)
        self.history = np.concatenate([counts, [0, docs]]).astype(np.float64)
        self.p = np.maximum(self.count, 1) / (tokens + 1)

    def numbers(self, h: np.ndarray) -> np.ndarray:
        """-1 for other words."""
        if not len(self.words):
            return np.full(len(h), -1, np.int64)
        k = np.minimum(np.searchsorted(self.words, h), len(self.words) - 1)
        return np.where(self.words[k] == h, k, -1)


def home(name: np.ndarray, parts: int) -> np.ndarray:
    return (tx.mix(name) % np.uint64(parts)).astype(np.int32)


def _word_counts(rows: DataFrame) -> DataFrame:
    def run(batches):
        for batch in batches:
            h = [tx.Words(data, off, "solid").hashes for _, _, data, off in tx.blocks(batch.column(0))]
            w, n = np.unique(np.concatenate(h) if h else np.zeros(0, np.uint64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(w.view(np.int64)), pa.array(n)], names=["w", "n"])

    return common.map_arrow(rows.select("text"), run, "w long, n long").groupBy("w").agg(F.sum("n").alias("n"))


def _stretches(place: np.ndarray, off: np.ndarray, seen: dict):
    """(place, first row in it, from, to) of the stretches of a batch."""
    at, n = 0, len(place)
    change = np.concatenate([np.flatnonzero(np.diff(place)) + 1, [n]])
    while at < n:
        to = int(change[np.searchsorted(change, at, "right")])
        to = min(to, at + SORTED_DOCS, max(at + 1, int(np.searchsorted(off, off[at] + SORTED_BYTES, "right")) - 1))
        p = int(place[at])
        first = seen.get(p, 0)
        seen[p] = first + to - at
        yield p, first, at, to
        at = to


def _hashes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words, and where each text's begin."""
    h, ptr = [np.zeros(0, np.uint64)], [np.zeros(1, np.int64)]
    for _, _, data, off in tx.blocks(column):
        w = tx.Words(data, off, "solid")
        h.append(w.hashes)
        ptr.append(w.ptr[1:] + ptr[-1][-1])
    return np.concatenate(h), np.concatenate(ptr)


def _made(out: list[tuple]) -> pa.Table:
    kinds = [pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.list_(pa.float64()), pa.list_(pa.binary())]
    return pa.table({f.split()[0]: pa.array([r[i] for r in out], kinds[i]) for i, f in enumerate(_MADE.split(", "))})


def _by_part(dest: np.ndarray, columns: list[np.ndarray]):
    """The columns' rows of each destination."""
    order = np.argsort(dest, kind="stable")
    dest = dest[order]
    cut = [0, *(np.flatnonzero(np.diff(dest)) + 1).tolist(), len(dest)] if len(dest) else [0]
    for a, b in zip(cut, cut[1:]):
        yield int(dest[a]), [pack(c[order[a:b]]) for c in columns]


class _Counter:
    """Sums over items of some groups (``of``: the group of each item, ``size`` groups)."""

    def __init__(self, of: np.ndarray, size: int):
        self.of, self.size = of, size

    def __call__(self, values: np.ndarray) -> np.ndarray:
        return np.bincount(self.of, values, self.size)

    def by_count(self, c: np.ndarray) -> list[np.ndarray]:
        """Numbers of items with counts 1..CUT, the mass that larger counts give up, and what they keep."""
        big = np.where(c > CUT, c, 0)
        return [*(self(c == r) for r in range(1, CUT + 1)), self(big * (1 - tail(big))), self(big * tail(big))]


def score(docs: DataFrame, held_out, vocabulary: int = VOCABULARY, part_tokens: int = PART_TOKENS) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score); held_out: a condition on doc_id."""
    spark = docs.sparkSession
    rows = _located(docs).withColumn("held", F.coalesce(held_out, F.lit(False)))
    train = rows.where(~F.col("held"))
    words = common.stored(_word_counts(train), "katz-words")
    n_docs = train.count()
    total, kinds = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    tokens, types = total + n_docs, kinds + (n_docs > 0)
    top = words.orderBy(F.desc("n"), "w").limit(vocabulary).toArrow()
    names, counts = top["w"].to_numpy().view(np.uint64), top["n"].to_numpy()
    order = np.argsort(names)
    parts = max(2, -(-tokens // part_tokens))
    shared = spark.sparkContext.broadcast((names[order], counts[order], n_docs, tokens))
    limit = tokens / (2 * parts)

    def blocks(batches):
        """Triples of a stretch, in one block for each partition, and the stretch's documents."""
        v = Vocabulary(*shared.value)
        very = v.history > limit
        logs = np.log10(v.count + 1)
        logs[v.end :] = 0
        logs = np.append(logs, 0.0)  # for words without a number
        seen: dict = {}
        names = ["part", "bid", "first", "held", "keys", "runs", "docs", "others", "ids", "base"]
        kinds = [pa.int32(), pa.int64(), pa.int64(), *[pa.binary()] * 5, pa.list_(pa.int64()), pa.binary()]
        for batch in batches:
            _, off = tx.buffers(batch.column(1))
            for bid, start, lo, hi in _stretches(batch.column(2).to_numpy(), off, seen):
                h, ptr = _hashes(batch.column(1).slice(lo, hi - lo))
                n = hi - lo
                size = np.diff(ptr) + 1
                begin = np.cumsum(size) - size
                token = np.full(len(h) + n + 2, v.start, np.int64)
                token[2:][begin + size - 1] = v.end
                inner = np.ones(len(h) + n, bool)
                inner[begin + size - 1] = False
                token[2:][inner] = v.numbers(h)
                hashed = np.zeros(len(token), np.uint64)
                hashed[2:][inner] = h
                opens = np.zeros(len(inner), bool)
                opens[begin] = True
                doc = np.repeat(np.arange(n, dtype=np.uint16), size)
                bits = np.packbits(batch.column(3).slice(lo, n).to_numpy(zero_copy_only=False).astype(bool)).tobytes()
                out = [(int(home(np.array([bid ^ start], np.int64).view(np.uint64), parts)[0]), bid, start, bits, None, None, None, None, batch.column(0).slice(lo, n).to_pylist(), pack(np.bincount(doc, logs[token[2:]], n)))]
                for a in range(0, len(inner), SORTED):
                    b = min(len(inner), a + SORTED)
                    near = token[a : b + 2].copy()
                    far = near < 0
                    others, which = np.unique(hashed[a : b + 2][far], return_inverse=True)
                    near[far] = which + v.numbered
                    u, m, w = near[:-2].copy(), near[1:-1].copy(), near[2:]
                    first = opens[a:b]
                    m[first] = v.start
                    u[first] = v.start
                    u[1:][first[:-1]] = v.start
                    if a and opens[a - 1]:
                        u[0] = v.start
                    name = np.concatenate([v.names, others])
                    part = home(name, parts)[m]
                    often = np.flatnonzero(np.concatenate([very, np.zeros(len(others), bool)])[m])
                    part[often] = home(name[m[often]] ^ (name[w[often]] * np.uint64(3)), parts)
                    key = (m << 42) | (w << 21) | u
                    order = np.argsort(key)
                    order = order[np.argsort(part[order].astype(np.uint16) if parts <= 1 << 16 else part[order], kind="stable")]
                    key, part, held_by = key[order], part[order], doc[a:b][order]
                    cut = np.searchsorted(part, np.arange(parts + 1)) if parts < len(part) else np.concatenate([np.flatnonzero(np.diff(part, prepend=-1)), [len(part)]])
                    mark = np.zeros(v.numbered + len(others), bool)
                    for lo_, hi_ in zip(cut[:-1].tolist(), cut[1:].tolist()):
                        if lo_ == hi_:
                            continue
                        k = key[lo_:hi_]
                        s = np.flatnonzero(np.diff(k, prepend=-1))
                        runs = np.diff(s, append=len(k)).astype(np.uint32)
                        k = k[s]
                        mark[:] = False
                        for shift in (42, 21, 0):
                            mark[(k >> shift) & 0x1FFFFF] = True
                        used = np.flatnonzero(mark[v.numbered :])
                        named = pack(np.concatenate([(used + v.numbered).astype(np.uint64), others[used]])) if len(used) else None
                        out.append((int(part[lo_]), bid, start, bits, pack(np.diff(k, prepend=0)), pack(runs), pack(held_by[lo_:hi_]), named, None, None))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(kinds)], names=names)

    dealt = common.map_arrow(rows.select("doc_id", "text", "place", "held"), blocks, "part int, bid long, first long, held binary, keys binary, runs binary, docs binary, others binary, ids array<long>, base binary")

    def count(group: pa.Table) -> pa.Table:
        """One partition: counts its n-grams, scores what is seen, and asks for the rest."""
        v = Vocabulary(*shared.value)
        part, end, start, numbered = group["part"][0].as_py(), v.end, v.start, v.numbered
        out: list[tuple] = []
        rows = []
        for r in group.to_pylist():
            if r["keys"] is None:
                out.append((part, "ids", r["bid"], r["first"], None, [pack(np.array([x is None for x in r["ids"]], np.uint8)), pack(np.array([x or 0 for x in r["ids"]], np.int64)), r["held"], r["base"]]))
            else:
                rows.append(r)
        if not rows:
            return _made(out)
        named = [unpack(r["others"]).reshape(2, -1) if r["others"] else np.zeros((2, 0), np.uint64) for r in rows]
        others = np.unique(np.concatenate([x[1] for x in named]))
        name = np.concatenate([v.names, others])
        mids, lasts, learned, runs, docs_of = [], [], [], [], []
        for r, (local, own) in zip(rows, named):
            k = np.cumsum(unpack(r["keys"]))
            sides = [k >> 42, (k >> 21) & 0x1FFFFF, k & 0x1FFFFF]
            if len(local):  # numbers of the block become numbers of the partition
                to, local = np.searchsorted(others, own) + numbered, local.astype(np.int64)
                for side in sides:
                    far = side >= numbered
                    side[far] = to[np.searchsorted(local, side[far])]
            runs.append(unpack(r["runs"]).astype(np.int64))
            docs_of.append(unpack(r["docs"]))
            held = np.unpackbits(np.frombuffer(r["held"], np.uint8)).astype(bool)
            learned.append(np.add.reduceat((~held[docs_of[-1]]).astype(np.int64), np.cumsum(runs[-1]) - runs[-1]))
            mids.append((sides[0] << 32) | sides[1])
            lasts.append(sides[2])
        del group, named
        pair, at = np.unique(np.concatenate(mids), return_inverse=True)
        del mids
        at <<= 32
        at |= np.concatenate(lasts)
        del lasts
        triple, of = np.unique(at, return_inverse=True)
        of = of.astype(np.int32)
        t_pair, t_u = (triple >> 32).astype(np.int32), (triple & LOW).astype(np.int32)
        del triple, at
        c3 = np.bincount(of, np.concatenate(learned), len(t_u)).astype(np.int32)
        c2 = np.bincount(t_pair, c3, len(pair)).astype(np.int32)
        p_w = (pair & LOW).astype(np.int32)
        mid, p_mid = np.unique(pair >> 32, return_inverse=True)
        p_mid = p_mid.astype(np.int32)
        very = np.zeros(len(mid), bool)
        close = mid < numbered
        very[close] = v.history[mid[close]] > limit
        g = np.bincount(p_mid, c2, len(mid))
        g[very] = v.history[mid[very]]
        t_mid = p_mid[t_pair]
        del learned
        opening = mid[t_mid] == start
        hist, t_hist = np.unique((t_mid.astype(np.int64) << 32) | t_u, return_inverse=True)
        t_hist, h_mid = t_hist.astype(np.int32), (hist >> 32).astype(np.int32)
        h = np.bincount(t_hist, c3, len(hist))
        t_w, t_c2, t_g = p_w[t_pair], c2[t_pair], g[t_mid]

        seen3 = (c3 > 0) & ~opening
        seen2 = ~seen3 & (t_c2 > 0)
        new2 = ~seen3 & (t_c2 == 0)
        log = lambda x, ok: np.log10(np.where(ok, x, 1.0))
        near = t_w < numbered
        value = -log(t_c2, (t_c2 > 0) & (t_w != end))  # the count of the history that the word behind has
        value += log(c3, seen3) + log(tail(c3), seen3 & (c3 > CUT))
        value += log(t_c2, seen2) + log(tail(t_c2), seen2 & (t_c2 > CUT)) - log(t_g, ~seen3 & (t_g > 0))
        value += log(v.p[np.where(near, t_w, end)], new2 & near)
        kind = np.where(seen3 & (c3 <= CUT), c3, np.where(seen2 & (t_c2 <= CUT), CUT + t_c2, 0)).astype(np.int16)
        t_rare = (mid >= numbered)[t_mid]  # a document's frequent words are known where it was read

        counts3, counts2 = (np.bincount(c[(c > 0) & (c <= CUT + 1)], minlength=CUT + 2)[1:] for c in (np.where(opening, 0, c3), c2))
        out.append((part, "count", None, None, [*map(float, counts3), *map(float, counts2)], None))

        # What unseen triples ask for, and the tables that will answer.
        t_very = very[t_mid]
        asks = {
            "history": ~seen3 & ~opening & ~t_very & (h[t_hist] > 0),
            "spread": ~seen3 & ~opening & t_very,
            "middle": new2 & (t_g > 0) & ~t_very,
            "often": new2 & (t_g > 0) & t_very,
            "word": new2 & ~near,
        }
        asked_h, asked_m = np.zeros(len(hist), bool), np.zeros(len(mid), bool)
        asked_h[t_hist[asks["history"]]] = True
        asked_m[t_mid[asks["middle"]]] = True
        place_h, place_m = np.cumsum(asked_h) - 1, np.cumsum(asked_m) - 1
        spread = lambda k: tx.mix(name[mid[t_mid[k]]] + tx.mix(name[t_u[k]]))
        key_of = {"history": lambda k: place_h[t_hist[k]].astype(np.uint64), "middle": lambda k: place_m[t_mid[k]].astype(np.uint64), "often": lambda k: mid[t_mid[k]].astype(np.uint64), "word": lambda k: name[t_w[k]], "spread": spread}
        if asked_h.any():
            use = seen3 & asked_h[t_hist]
            sums = _Counter(place_h[t_hist[use]], int(asked_h.sum()))
            out.append((part, "history", None, None, None, [pack(x) for x in (*sums.by_count(c3[use])[: CUT + 1], *(y for i, y in enumerate(sums.by_count(t_c2[use])) if i != CUT), g[h_mid[asked_h]])]))
        live = c2 > 0
        mass = np.where(p_w < numbered, v.count[np.where(p_w < numbered, p_w, 0)], 0.0)
        if asked_m.any():
            use = live & asked_m[p_mid]
            sums = _Counter(place_m[p_mid[use]], int(asked_m.sum()))
            out.append((part, "middle", None, None, None, [pack(x) for x in (*sums.by_count(c2[use])[: CUT + 1], sums(mass[use]), name[mid[asked_m]])]))
        for k in np.flatnonzero(very).tolist():
            use = live & (p_mid == k)
            sums = _Counter(np.zeros(int(use.sum()), np.int64), 1)
            out.append((part, "often", None, int(mid[k]), [float(x[0]) for x in (*sums.by_count(c2[use])[: CUT + 1], sums(mass[use]))], None))
        if very.any():
            k = np.flatnonzero(seen3 & t_very)
            key = spread(k)
            out += [(to, "share", None, None, None, x) for to, x in _by_part(home(key, parts), [key, c3[k].astype(np.uint32), t_c2[k].astype(np.uint32), mid[t_mid[k]].astype(np.uint32)])]
        rare = np.flatnonzero((mid >= numbered) & (g > 0))
        if len(rare):  # counts of words, and the word mass that they add to the histories before them
            out.append((part, "words", None, None, None, [pack(name[mid[rare]]), pack(g[rare])]))
            k = np.flatnonzero((h > 0) & (mid[h_mid] >= numbered))
            u, which = np.unique(hist[k] & LOW, return_inverse=True)
            add = np.bincount(which, g[h_mid[k]], len(u))
            hot = np.zeros(len(u), bool)
            hot[u < numbered] = v.history[u[u < numbered]] > limit
            out += [(part, "often", None, int(x), [0.0] * (CUT + 1) + [float(y)], None) for x, y in zip(u[hot].tolist(), add[hot].tolist())]
            out += [(to, "mass", None, None, None, x) for to, x in _by_part(home(name[u[~hot]], parts), [name[u[~hot]], add[~hot]])]

        # Sums by document, and the asking documents.
        ask_rows: dict[str, list] = {k: [] for k in asks}
        from_ = 0
        asking = np.logical_or.reduce(list(asks.values()))
        for r, run, doc in zip(rows, runs, docs_of):
            idx = np.repeat(of[from_ : from_ + len(run)], run)
            from_ += len(run)
            n = int(doc.max()) + 1
            by_kind = np.bincount(doc.astype(np.int64) * (2 * CUT + 1) + kind[idx], minlength=n * (2 * CUT + 1)).reshape(n, -1)
            rare = t_rare[idx]
            ds, which = np.unique(doc[rare], return_inverse=True)
            rare = g[t_mid[idx[rare]]]
            sums = [pack(np.bincount(doc, value[idx], n)), pack(ds), pack(np.bincount(which, np.log10(rare + 1), len(ds))), pack(np.bincount(which, rare == 0, len(ds)).astype(np.uint32))]
            out.append((part, "seen", r["bid"], r["first"], None, [*sums, *(pack(x.astype(np.uint16 if len(doc) < 1 << 16 else np.uint32)) for x in by_kind.T)]))
            some = asking[idx]
            if some.any():
                idx, doc = idx[some], doc[some]
                for what, flag in asks.items():
                    on = flag[idx]
                    if on.any():
                        k = int(on.sum())
                        ask_rows[what].append((key_of[what](idx[on]), np.full(k, r["bid"], np.int64), np.full(k, r["first"], np.int64), doc[on]))
        for what, got in ask_rows.items():
            if got:
                cols = [np.concatenate(x) for x in zip(*got)]
                dest = home(cols[0], parts) if what in ("word", "spread") else np.full(len(cols[0]), part, np.int32)
                out += [(to, f"ask {what}", None, None, None, x) for to, x in _by_part(dest, cols)]
        made = _made(out)
        del rows, runs, docs_of, ask_rows, out
        common.give_back()
        return made

    path = common.scratch(spark, "katz-counts")
    dealt.groupBy("part").applyInArrow(count, _MADE).write.partitionBy("kind").parquet(path)
    made = spark.read.schema("part int, bid long, first long, n array<double>, x array<binary>, kind string").parquet(path)

    # Discounts, and the weights of the very frequent middle words (at most two for each partition).
    slots = lambda k: [F.coalesce(F.sum(F.col("n")[i]), F.lit(0.0)).alias(f"s{i}") for i in range(k)]
    sums = [int(x) for x in made.where("kind = 'count'").agg(*slots(2 * CUT + 2)).first()]
    d3, d2 = discounts(sums[: CUT + 1]), discounts(sums[CUT + 1 :])
    often = made.where("kind = 'often'").groupBy("first").agg(*slots(CUT + 2)).orderBy("first").collect()
    often_at = np.array([r["first"] for r in often], np.int64)
    often_log = weights(np.array([list(r)[1:] for r in often], float).reshape(len(often), CUT + 2).T, d2, tokens)
    back = spark.sparkContext.broadcast((d3, d2, often_at, often_log))

    def answer(group: pa.Table) -> pa.Table:
        """One partition: what asking documents get, summed for each of them."""
        d3, d2, often_at, often_log = back.value
        by: dict[str, list] = {}
        for kind, x in zip(group["kind"].to_pylist(), group["x"].to_pylist()):
            by.setdefault(kind, []).append([unpack(y) for y in x])
        joined = lambda kind: [np.concatenate(c) for c in zip(*by[kind])] if kind in by else None
        got: list[tuple] = []

        def give(what: str, values) -> None:
            if asked := joined(f"ask {what}"):
                got.append((values(asked[0]), *asked[1:]))

        def find(keys: np.ndarray, x: np.ndarray, values: np.ndarray, none: float) -> np.ndarray:
            if not len(keys):
                return np.full(len(x), none)
            k = np.minimum(np.searchsorted(keys, x), len(keys) - 1)
            return np.where(keys[k] == x, values[k], none)

        r = np.arange(1, CUT + 1)[:, None]
        if t := joined("history"):
            free = ((1 - d3[1:, None]) * r * np.stack(t[:CUT])).sum(0) + t[CUT]
            lower = ((d2[1:, None] * r * np.stack(t[CUT + 1 : 2 * CUT + 1])).sum(0) + t[2 * CUT + 1]) / t[2 * CUT + 2]
            logs = np.log10(free / (1 - lower))
            give("history", lambda k: logs[k.astype(np.int64)])
        if t := joined("middle"):
            names, *sent = t[-1], *(joined("mass") or (np.zeros(0, np.uint64), np.zeros(0)))
            u, which = np.unique(sent[0], return_inverse=True)
            extra = find(u, names, np.bincount(which, sent[1], len(u)), 0.0)
            logs_m = weights(np.stack([*t[: CUT + 1], t[CUT + 1] + extra]), d2, tokens)
            give("middle", lambda k: logs_m[k.astype(np.int64)])
        give("often", lambda k: often_log[np.searchsorted(often_at, k.astype(np.int64))])
        if "ask word" in by:
            w, c = joined("words") or (np.zeros(0, np.uint64), np.zeros(0))
            order = np.argsort(w)
            give("word", lambda k: np.log10(find(w[order], k, c[order], 1.0) / (tokens + 1)))
        if "ask spread" in by:
            history = Vocabulary(*shared.value).history
            key, s3, s2, m = joined("share") or (np.zeros(0, np.uint64), *[np.zeros(0, np.uint32)] * 3)
            s3, s2 = s3.astype(np.int64), s2.astype(np.int64)
            u, which = np.unique(key, return_inverse=True)
            free = np.bincount(which, s3 * (1 - factor(s3, d3)), len(u))
            lower = np.bincount(which, s2 * factor(s2, d2) / history[m], len(u))
            give("spread", lambda k: find(u, k, np.log10(free / (1 - lower)), 0.0))
        out = []
        if got:
            value, bid, first, doc = (np.concatenate(c) for c in zip(*got))
            order = np.lexsort((doc, first, bid))
            value, bid, first, doc = (c[order] for c in (value, bid, first, doc))
            edge = np.flatnonzero((np.diff(bid, prepend=bid[0]) != 0) | (np.diff(first, prepend=first[0]) != 0))
            for a, b in zip([0, *edge.tolist()], [*edge.tolist(), len(doc)]):
                ds, which = np.unique(doc[a:b], return_inverse=True)
                out.append((None, "more", int(bid[a]), int(first[a]), None, [pack(ds), pack(np.bincount(which, value[a:b]))]))
        made = _made(out)
        del by, got, out
        common.give_back()
        return made

    asked = made.where("kind in ('history', 'middle', 'mass', 'words', 'share', 'ask history', 'ask middle', 'ask often', 'ask word', 'ask spread')")
    more = asked.select("part", "kind", "x").groupBy("part").applyInArrow(answer, _MADE)
    end_log = float(np.log10(n_docs + 1))
    denominator = float(np.log10(tokens + types + 1))

    def add(group: pa.Table) -> pa.Table:
        """One stretch of documents: what all partitions have found for it."""
        d3, d2, _, _ = back.value
        logs = np.log10(np.concatenate([d3[1:], d2[1:]]))
        kinds, xs = group["kind"].to_pylist(), group["x"].to_pylist()
        null, ids, bits, base = xs[kinds.index("ids")]
        null, ids = unpack(null).astype(bool), unpack(ids)
        n = len(ids)
        total, base, unknown, tokens_of = np.zeros(n), unpack(base).copy(), np.zeros(n, np.int64), np.zeros(n, np.int64)
        for kind, x in zip(kinds, xs):
            if kind == "more":
                total[unpack(x[0]).astype(np.int64)] += unpack(x[1])
            elif kind == "seen":
                s = unpack(x[0])
                k = len(s)
                by_kind = [unpack(y) for y in x[4:]]
                ds = unpack(x[1])
                base[ds] += unpack(x[2])
                unknown[ds] += unpack(x[3])
                total[:k] += s
                for c, weight in zip(by_kind[1:], logs):
                    total[:k] += c * weight
                tokens_of[:k] += np.sum(by_kind, axis=0, dtype=np.int64)
        held = np.unpackbits(np.frombuffer(bits, np.uint8))[:n].astype(bool)
        base += end_log - tokens_of * denominator
        return pa.table({"doc_id": pa.array(ids, mask=null), "held_out": pa.array(held), "n_tokens": pa.array(tokens_of), "n_known": pa.array(tokens_of - 1 - unknown + (n_docs > 0)), "train_tokens": pa.array(np.full(n, tokens, np.int64)), "base_score": pa.array(base), "score": pa.array(total)})

    cols = ("bid", "first", "kind", "x")
    found = made.where("kind in ('ids', 'seen')").select(*cols).unionByName(more.select(*cols))
    return found.groupBy("bid", "first").applyInArrow(add, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def weights(sums: np.ndarray, d: np.ndarray, tokens: int) -> np.ndarray:
    """log10 of what discounting frees from the pairs of histories, over the word mass of their unseen successors.
    sums: numbers of pairs with counts 1..CUT, what larger ones give up, and the token counts of all successors."""
    free = ((1 - d[1:, None]) * np.arange(1, CUT + 1)[:, None] * sums[:CUT]).sum(0) + sums[CUT]
    return np.log10(np.maximum(free, 1e-300) / (1 - sums[CUT + 1] / (tokens + 1)))


def report(docs: DataFrame) -> DataFrame:
    """One row for each document; documents whose crc32(doc_id) mod 7 is 2 are held out."""
    held = F.crc32(F.col("doc_id").cast("string")) % 7 == 2
    return score(docs, held)
