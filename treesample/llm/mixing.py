"""Mixing sources to target weights by balanced sampling (the cube method).

Each source gets a target number of words: weights share out the whole corpus, a target stops at ``cap``
times its source, and what is over is shared out again. A document of a source with target / size = f is taken
floor(f) times, and once more with probability f - floor(f). Those fractional probabilities are settled by the
cube method: three undecided documents at a time move along the null space of the balancing constraints
(number of documents, number of words), until one of them is decided; so both totals stay exact while more
than two documents are left. The flight runs in buckets of about ``bucket`` documents of one source (a source
of any size is spread over many buckets); each leaves two documents at most, which meet again in buckets of
the next level, until a single bucket is left for each source. Its last two documents are the landing
problem: the word constraint is given up first, then the document constraint.

Random numbers come from (seed, source, level, bucket) and rows are taken in the order of their keys: reruns
agree under any partitioning.

Defined cases: null text has no words; null sources are one source, last in order; documents without words
cost nothing; rows that agree in id, source and text share one decision; an empty table gives an empty mix.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from . import text as tx

_EPS = 1e-9


def word_counts(docs: DataFrame, keep: list[str], text: str = "text", size: str = "size") -> DataFrame:
    """The columns ``keep`` and the number of words of the text."""
    cols = docs.select(*keep, text)
    schema = T.StructType([*(cols.schema[c] for c in keep), T.StructField(size, T.LongType())])

    def run(batches, at=len(keep), names=[*keep, size]):
        for b in batches:
            n = [tx.Words(data, off, "solid", hashed=False).counts() for _, _, data, off in tx.blocks(b.column(at))]
            yield pa.RecordBatch.from_arrays([*b.columns[:at], pa.array(np.concatenate(n) if n else np.zeros(0), pa.int64())], names=names)

    return common.map_arrow(cols, run, schema)


def targets(sizes: list[int], weights: tuple[float, ...] = (5, 2, 1), cap: float = 3.0) -> list[float]:
    """Target words of each source: shares by weight, none above cap times its size, excess shared out again."""
    n, total = len(sizes), sum(sizes)
    w = [weights[i % len(weights)] for i in range(n)]
    out, free = [0.0] * n, set(range(n))
    while free:
        rest = total - sum(out[i] for i in range(n) if i not in free)
        unit = rest / sum(w[i] for i in free)
        over = {i for i in free if w[i] * unit > cap * sizes[i]}
        for i in over or free:
            out[i] = float(cap * sizes[i]) if over else w[i] * unit
        free = free - over if over else set()
    return out


def flight(prob: list[float], size: list[int], rng: np.random.Generator, landing: bool) -> list[float]:
    """Moves probabilities along the null space of (count, size) until all but two at most are 0 or 1; with
    ``landing``, all are."""
    p = [1.0 if x > 1 - _EPS else 0.0 if x < _EPS else x for x in prob]
    todo = [i for i, x in enumerate(p) if 0 < x < 1]
    todo.reverse()
    draws, used = rng.random(1024), 0
    live: list[int] = []
    while True:
        while len(live) < 3 and todo:
            live.append(todo.pop())
        if len(live) == 3:
            a, b, c = (size[i] for i in live)
            u = (b - c, c - a, a - b) if not (a == b == c) else (1, -1, 0)
        elif len(live) == 2 and (landing or size[live[0]] == size[live[1]]):
            u = (1, -1)
        elif len(live) == 1 and landing:
            u = (1,)
        else:
            return p
        up = min(((1 - p[i]) if x > 0 else p[i]) / abs(x) for i, x in zip(live, u) if x)
        down = min((p[i] if x > 0 else (1 - p[i])) / abs(x) for i, x in zip(live, u) if x)
        if used == len(draws):
            draws, used = rng.random(1024), 0
        step = up if draws[used] * (up + down) < down else -down
        used += 1
        rest = []
        for i, x in zip(live, u):
            y = p[i] + step * x
            p[i] = y = 1.0 if y > 1 - _EPS else 0.0 if y < _EPS else y
            if 0 < y < 1:
                rest.append(i)
        live = rest


def _fly(units: DataFrame, level: int, seed: int, landing: bool) -> DataFrame:
    """One flight in each (source_no, bucket)."""

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([("doc_id", "ascending"), ("text_hash", "ascending"), ("size", "ascending")])
        rng = np.random.Generator(np.random.PCG64([seed, level, group["source_no"][0].as_py(), group["bucket"][0].as_py()]))
        p = flight(group["prob"].to_pylist(), group["weight"].to_pylist(), rng, landing)
        return group.set_column(group.schema.get_field_index("prob"), "prob", pa.array(p, pa.float64()))

    return units.groupBy("source_no", "bucket").applyInArrow(run, units.schema)


def plan_mix(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: float = 3.0, seed: int = 17, bucket: int = 1024) -> DataFrame:
    """One row for each distinct (doc_id, source, text_hash): size, rows (how many such rows there are),
    source_size, target and copies."""
    spark = docs.sparkSession
    keyed = docs.select("doc_id", "source", F.xxhash64("text").alias("text_hash"), "text")
    units = word_counts(keyed, ["doc_id", "source", "text_hash"]).groupBy("doc_id", "source", "text_hash", "size").agg(F.count("*").alias("rows"))
    units = common.stored(units, "mix-units")
    # one row for each source: the mixture's specification, held by the driver
    totals = units.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).cast("long").alias("source_size"), F.count("*").alias("n")).collect()
    totals.sort(key=lambda r: (r.source is None, r.source or ""))
    goal = targets([r.source_size for r in totals], weights, cap)
    spec = [(i, r.source, r.source_size, g, r.n) for i, (r, g) in enumerate(zip(totals, goal))]
    kind = "source_no int, source_key string, source_size long, target double, n_units long"
    spec_df = spark.createDataFrame(spec, kind)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    buckets = lambda n: F.greatest(F.ceil(n / bucket), F.lit(1))
    pick = F.xxhash64("doc_id", "text_hash", F.lit(seed))
    df = (
        units.join(F.broadcast(spec_df) if len(spec) <= 100_000 else spec_df, F.col("source").eqNullSafe(F.col("source_key")))
        .withColumn("ratio", ratio)
        .withColumn("whole", F.floor(F.col("ratio") + _EPS))
        .withColumn("prob", F.greatest(F.lit(0.0), F.col("ratio") - F.col("whole")))
        .withColumn("weight", F.col("size") * F.col("rows"))
        .withColumn("buckets", buckets(F.col("n_units")))
        .withColumn("bucket", F.pmod(pick, F.col("buckets")))
        .select("doc_id", "source", "text_hash", "size", "rows", "source_size", "target", "source_no", "buckets", "whole", "weight", "prob", "bucket")
    )
    # the number of levels follows from the counts: a bucket leaves two units at most
    left, level, settled = max([r.n for r in totals], default=0), 0, None
    while True:
        n_left = -(-left // bucket)
        last = n_left <= 1
        flown = common.stored(_fly(df, level, seed, last), "mix-flight")
        done = flown.where("prob = 0 or prob = 1")
        settled = done if settled is None else settled.unionByName(done)
        if last:
            break
        # what the buckets of a source have left meets again in fewer buckets
        left, level = 2 * n_left, level + 1
        df = flown.where("prob > 0 and prob < 1").withColumn("buckets", buckets(2 * F.col("buckets")))
        df = df.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "text_hash", F.lit(seed + level)), F.col("buckets")))
    return settled.select("doc_id", "source", "text_hash", "size", "rows", "source_size", "target", (F.col("whole") + F.col("prob").cast("int")).cast("long").alias("copies"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: the rows of ``docs``, each as often as the plan takes it."""
    plan = plan_mix(docs.select("doc_id", "source", "text"), **options).where("copies > 0")
    own = {c: common.free_name(docs, f"_mix_{c}") for c in ("doc_id", "source", "text_hash", "copies", "copy")}
    plan = plan.select(*(F.col(c).alias(own[c]) for c in ("doc_id", "source", "text_hash", "copies")))
    same = docs["doc_id"].eqNullSafe(plan[own["doc_id"]]) & docs["source"].eqNullSafe(plan[own["source"]]) & (F.xxhash64(docs["text"]) == plan[own["text_hash"]])
    out = docs.join(plan, same).withColumn(own["copy"], F.explode(F.sequence(F.lit(1), F.col(own["copies"]))))
    return out.select(*(docs[c] for c in docs.columns))


def report(docs: DataFrame) -> DataFrame:
    """One row for each document row."""
    plan = plan_mix(docs.select("doc_id", "source", "text"))
    return plan.withColumn("_row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows")))).select(
        F.col("doc_id").cast("long").alias("doc_id"), "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken")
    )
