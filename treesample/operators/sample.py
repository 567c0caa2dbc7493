"""Sampling whole subtrees, the node-sampling baseline, and measures of a sample."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import cut, path_summary
from ..plans.descent import KEPT, ROOT, Group, Plan, plan_descent, sample_size

#: Rows of a driver-made table that are sent to all executors; larger ones are joined by shuffle.
BROADCAST_ROWS = 1_000_000


@dataclass
class SampleTree:
    """nodes: the node schema with ``gid`` and ``group_root`` (null for nodes above the sampled subtrees)."""

    nodes: DataFrame
    plan: Plan
    seed: int

    @property
    def n(self) -> int:
        return self.plan.n

    @property
    def m(self) -> int:
        return self.plan.m

    def groups(self) -> DataFrame:
        return groups_table(self.nodes.sparkSession, self.plan)


def small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def groups_table(spark: SparkSession, plan: Plan) -> DataFrame:
    rows = [(g.gid, g.key, g.level, g.n, g.m) for g in plan.groups]
    return spark.createDataFrame(rows, "gid int, key string, level int, n long, m long")


def plan_table(spark: SparkSession, plan: Plan) -> DataFrame:
    """(label_path, decision, gid, root_level)"""
    return spark.createDataFrame(list(plan.decisions), "label_path string, decision string, gid int, root_level int")


def plans_for(nodes: DataFrame, fractions: list, **variants) -> list[Plan]:
    """The descent plan of a tree for each fraction; collects one row for each distinct label path."""
    rows = [(r["label_path"], r["level"], r["tag"], r["n"]) for r in path_summary(nodes).groupBy("label_path", "level", "tag").agg(F.sum("n").alias("n")).collect()]
    return [plan_descent(rows, f, **variants) for f in fractions]


def plan_for(nodes: DataFrame, f, **variants) -> Plan:
    return plans_for(nodes, [f], **variants)[0]


def draw_key(seed: int, node_id: Column) -> Column:
    """The rank of a node in its group: the digest of seed and id, the same under any partitioning."""
    return F.md5(F.concat(F.lit(f"{seed}:"), node_id.cast("string")))


def srswor(roots: DataFrame, groups: list[tuple[int, int, int]], seed: int, prefilter: bool = True) -> DataFrame:
    """A simple random sample without replacement in each group. roots: (gid, node_id); groups: (gid, n, m).

    The m smallest keys of a group are wanted. A threshold on the key lets about m + 6 sqrt(m) + 30 rows of a group
    pass before anything is shuffled, so that a group of any size is no hot spot; should a group then have too
    few rows (next to impossible), it is ranked in full."""
    spark = roots.sparkSession
    share = lambda n, m: min(1.0, (m + 6 * m**0.5 + 30) / n) if prefilter and n else 1.0
    table = [(g, m, share(n, m)) for g, n, m in groups]
    keyed = roots.select("gid", "node_id", draw_key(seed, F.col("node_id")).alias("key"))
    u = F.conv(F.substring("key", 1, 15), 16, 10).cast("long") / F.lit(float(1 << 60))

    def pick(rows: list[tuple]) -> DataFrame:
        wanted = small(spark.createDataFrame(rows, "gid int, m long, share double"), len(rows))
        near = keyed.join(wanted, "gid").where((F.col("share") >= 1.0) | (u < F.col("share")))
        rank = F.row_number().over(Window.partitionBy("gid").orderBy("key", "node_id"))
        return near.withColumn("rank", rank).where(F.col("rank") <= F.col("m")).select("gid", "node_id")

    # the draw is small and read several times, so it is written once
    drawn = cut(pick(table)) if table else keyed.select("gid", "node_id").limit(0)
    if any(s < 1.0 for _, _, s in table):
        have = {r["gid"]: r["count"] for r in drawn.groupBy("gid").count().collect()}
        if short := {g for g, m, _ in table if have.get(g, 0) < m}:
            drawn = cut(pick([(g, m, 1.0 if g in short else s) for g, m, s in table]))
    return drawn


def subtree_sample(nodes: DataFrame, f, seed: int = 42, plan: Plan | None = None, prefilter: bool = True, store: bool = True, **variants) -> SampleTree:
    """Keeps a fraction f of the subtrees of each group that is large enough, whole, and everything above them.

    Three scans: one for the path summary, one that draws roots, and one that keeps the nodes whose ancestor at the
    group's level was drawn. The sample is written to the shared folder, so estimates read the sample and never the
    tree; with ``store=False`` it stays a plan over the tree. variants: threshold, group_by, rounding."""
    spark = nodes.sparkSession
    plan = plan or plan_for(nodes, f, **variants)
    marked = nodes.join(small(plan_table(spark, plan), len(plan.decisions)), "label_path")
    root = F.get("anc", F.col("root_level"))
    marked = marked.withColumn("group_root", root)
    roots = marked.where(F.col("decision") == ROOT).select("gid", "node_id")
    drawn = srswor(roots, [(g.gid, g.n, g.m) for g in plan.groups], seed, prefilter).select(F.col("node_id").alias("group_root"))
    drawn = small(drawn.withColumn("drawn", F.lit(True)), plan.m)
    chosen = marked.join(drawn, "group_root", "left").where((F.col("decision") == KEPT) | F.col("drawn"))
    chosen = chosen.select(*nodes.columns, "gid", "group_root")
    return SampleTree(cut(chosen) if store else chosen, plan, seed)


def subtree_samples(nodes: DataFrame, fractions: list, seed: int = 42, **variants) -> list[SampleTree]:
    """What ``subtree_sample`` draws for each fraction, with three scans for all of them: groups are numbered through
    over the draws, and the samples lie in one table, a row for each draw that a node is in."""
    spark = nodes.sparkSession
    plans = plans_for(nodes, fractions, **variants)
    first = [sum(len(p.groups) for p in plans[:i]) for i in range(len(plans))]
    decisions = [(path, i, decision, None if gid is None else gid + first[i], level) for i, p in enumerate(plans) for path, decision, gid, level in p.decisions]
    table = spark.createDataFrame(decisions, "label_path string, draw int, decision string, gid int, root_level int")
    marked = nodes.join(small(table, len(decisions)), "label_path").withColumn("group_root", F.get("anc", F.col("root_level")))
    # a root is looked at once for each draw, and ranked in the group that it has there
    roots = marked.where(F.col("decision") == ROOT).select("gid", "node_id")
    drawn = srswor(roots, [(g.gid + first[i], g.n, g.m) for i, p in enumerate(plans) for g in p.groups], seed)
    drawn = small(drawn.select("gid", F.col("node_id").alias("group_root"), F.lit(True).alias("drawn")), sum(p.m for p in plans))
    chosen = marked.join(drawn, ["gid", "group_root"], "left").where((F.col("decision") == KEPT) | F.col("drawn"))
    chosen = cut(chosen.select(*nodes.columns, "gid", "group_root", "draw"))
    return [SampleTree(chosen.where(F.col("draw") == i).withColumn("gid", F.col("gid") - first[i]).drop("draw"), p, seed) for i, p in enumerate(plans)]


def bernoulli_sample(nodes: DataFrame, f: float, seed: int = 42, **variants) -> SampleTree:
    """For comparison: each root is drawn by itself, so sample sizes vary; m is the size that came out."""
    spark = nodes.sparkSession
    plan = plan_for(nodes, f, **variants)
    marked = nodes.join(small(plan_table(spark, plan), len(plan.decisions)), "label_path").withColumn("group_root", F.get("anc", F.col("root_level")))
    u = F.conv(F.substring(draw_key(seed, F.col("group_root")), 1, 15), 16, 10).cast("long") / F.lit(float(1 << 60))
    out = marked.where((F.col("decision") == KEPT) | (u < float(f)))
    got = {r["gid"]: r["count"] for r in out.where(F.col("decision") == ROOT).groupBy("gid").count().collect()}
    groups = tuple(Group(g.gid, g.key, g.level, g.n, got.get(g.gid, 0), g.paths) for g in plan.groups)
    return SampleTree(out.select(*nodes.columns, "gid", "group_root"), Plan(plan.fraction, groups, plan.decisions), seed)


def redraw(sample: SampleTree, nodes: DataFrame, seed: int, **variants) -> SampleTree:
    """After a change: a new sample of the same fraction."""
    return subtree_sample(nodes, sample.plan.fraction, seed, **variants)


def save_sample(sample: SampleTree, path: str) -> None:
    """One stream of nodes for each tag, and the groups."""
    import json

    sample.nodes.write.mode("overwrite").partitionBy("tag").parquet(f"{path}/nodes")
    meta = json.dumps({"fraction": str(sample.plan.fraction), "seed": sample.seed, "groups": [[g.gid, g.key, g.level, g.n, g.m, list(g.paths)] for g in sample.plan.groups], "decisions": [list(d) for d in sample.plan.decisions]})
    sample.nodes.sparkSession.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/plan")


def load_sample(spark: SparkSession, path: str) -> SampleTree:
    import json

    meta = json.loads(spark.read.text(f"{path}/plan", wholetext=True).first()[0])
    groups = tuple(Group(g[0], g[1], g[2], g[3], g[4], tuple(g[5])) for g in meta["groups"])
    plan = Plan(Decimal(meta["fraction"]), groups, tuple(tuple(d) for d in meta["decisions"]))
    return SampleTree(spark.read.parquet(f"{path}/nodes"), plan, meta["seed"])


# Fractions and sizes

#: Bytes that a node takes in a compact store: tag number, parent and region.
NODE_BYTES = 16


def fraction_from_budget(budget: float, tree_size: float) -> Decimal:
    """The common fraction for all groups: budget over tree size."""
    return Decimal(str(min(1.0, budget / tree_size)))


def expected_size(rows: list[tuple[str, int, str, int]], f, **variants) -> tuple[float, int]:
    """(expected nodes of a sample, nodes kept above the subtrees) from a path summary."""
    plan = plan_descent(rows, f, **variants)
    count = {p: n for p, _, _, n in rows}
    share = {g.gid: g.m / g.n for g in plan.groups}
    kept = sum(count[p] for p, d, _, _ in plan.decisions if d == KEPT)
    return kept + sum(count[p] * share[g] for p, d, g, _ in plan.decisions if d != KEPT), kept


def fraction_exact(rows: list[tuple[str, int, str, int]], budget_nodes: float, rounds: int = 40, **variants) -> Decimal:
    """The largest fraction whose expected sample, kept nodes included, stays within the budget (bisection)."""
    low, high = 0.0, 1.0
    for _ in range(rounds):
        mid = (low + high) / 2
        if mid and expected_size(rows, f"{mid:.12f}", **variants)[0] <= budget_nodes:
            low = mid
        else:
            high = mid
    return Decimal(f"{low:.12f}")


def budget_report(sample: SampleTree, budget_nodes: float | None = None) -> DataFrame:
    """One row: nodes kept and drawn, modelled bytes, and the distance from the budget."""
    drawn = F.count("group_root")
    every = F.count("*")
    return sample.nodes.agg(
        every.alias("nodes"), (every - drawn).alias("kept_nodes"), drawn.alias("drawn_nodes"), (every * NODE_BYTES).alias("model_bytes"),
        F.lit(budget_nodes).cast("double").alias("budget_nodes"), (every / F.lit(budget_nodes).cast("double") - 1).alias("budget_error"),
    )


def group_size_stats(nodes: DataFrame, plan: Plan) -> DataFrame:
    """Mean, spread and extremes of subtree sizes in each group: subtrees of a group should be alike."""
    marked = nodes.join(small(plan_table(nodes.sparkSession, plan), len(plan.decisions)).where(F.col("decision") != KEPT), "label_path")
    size = marked.groupBy("gid", F.get("anc", F.col("root_level")).alias("root")).agg(F.count("*").alias("size"))
    stats = size.groupBy("gid").agg(F.count("*").alias("n"), F.avg("size").alias("mean"), F.stddev_samp("size").alias("sd"), F.min("size").alias("least"), F.max("size").alias("most"))
    return stats.join(groups_table(nodes.sparkSession, plan).select("gid", "key", "level"), "gid").withColumn("cv", F.try_divide("sd", "mean"))


# The baseline that draws nodes one by one


def node_sample(nodes: DataFrame, f, seed: int = 42) -> tuple[DataFrame, dict[str, tuple[int, int]]]:
    """Draws nodes of each tag independently. Returns them and (n, m) of each tag."""
    f = Decimal(str(f))
    counts = sorted((r["tag"], r["count"]) for r in nodes.groupBy("tag").count().collect())
    sizes = {t: (n, sample_size(n, f, "floor")) for t, n in counts}
    number = nodes.sparkSession.createDataFrame([(t, i) for i, (t, _) in enumerate(counts)], "tag string, gid int")
    roots = nodes.join(small(number, len(counts)), "tag").select("gid", "node_id")
    drawn = srswor(roots, [(i, *sizes[t]) for i, (t, _) in enumerate(counts)], seed).select("node_id")
    return nodes.join(small(drawn, sum(m for _, m in sizes.values())), "node_id", "left_semi").select(*nodes.columns), sizes
