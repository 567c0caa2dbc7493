"""Evaluation of patterns on a node table; the same code serves whole trees and samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import DESCENDANT, EXISTENTIAL, LINEAR, REGULAR, Node, TwigPattern, embeddings_on_path, path_regex

_OPS = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b}


def _fits(node: Node) -> Column:
    """Tag and value tests of a pattern node."""
    ok = F.lit(True) if node.tag == "*" else F.col("tag") == node.tag
    if node.tag == "*":
        ok = ~F.col("tag").startswith("@") & (F.col("tag") != "#text")
    for op, lit in node.tests:
        ok = ok & F.coalesce(_OPS[op](F.col("num") if isinstance(lit, float) else F.col("value"), F.lit(lit)), F.lit(False))
    if node.parent is None and node.axis != DESCENDANT:
        ok = ok & (F.col("level") == 0)
    return ok


def stream(nodes: DataFrame, node: Node) -> DataFrame:
    """The data nodes that a pattern node may bind."""
    return nodes.where(_fits(node))


def _up(df: DataFrame, axis: str) -> DataFrame:
    """Adds ``up``: the parent, or one row for each proper ancestor."""
    return df.withColumn("up", F.explode(F.slice("anc", 1, F.size("anc") - 1)) if axis == DESCENDANT else F.col("parent_id"))


def match_regular(nodes: DataFrame, pattern: TwigPattern, value: int | None = None, strategy: str = "explode") -> DataFrame:
    """All matches: q0, q1, ... (data nodes), with r0, r1, ... (drawn subtrees as (gid, root), null above them) on
    a sample, and ``v``, the number at pattern node ``value``. strategy for the descendant axis: 'explode' joins
    on ancestors, 'region' on containment of regions (``label_regions``), 'stack' merges in document order."""
    sampled = "group_root" in nodes.columns
    out = None
    for n in pattern.nodes:
        root = F.when(F.col("group_root").isNotNull(), F.struct("gid", "group_root")) if sampled else None
        extra = [root.alias(f"r{n.qid}")] if sampled else []
        if n.qid == value:
            extra.append(F.col("num").alias("v"))
        s = stream(nodes, n)
        if out is None:
            out = s.select(F.col("node_id").alias(f"q{n.qid}"), *extra)
        elif n.axis == DESCENDANT and strategy != "explode":
            pairs = _contained(stream(nodes, pattern.nodes[n.parent]), s, strategy)
            right = s.select(F.col("node_id").alias("_d"), *extra).join(pairs, "_d").withColumnsRenamed({"_d": f"q{n.qid}", "_a": "_up"})
            out = out.join(right, F.col(f"q{n.parent}") == F.col("_up")).drop("_up")
        else:
            right = _up(s, n.axis).select(F.col("node_id").alias(f"q{n.qid}"), F.col("up").alias("_up"), *extra)
            out = out.join(right, F.col(f"q{n.parent}") == F.col("_up")).drop("_up")
    return out


def _contained(above: DataFrame, below: DataFrame, strategy: str) -> DataFrame:
    """(_a, _d) pairs of ancestor and descendant by regions; both sides have region_key, start and stop."""
    a = above.select(F.col("node_id").alias("_a"), F.col("region_key").alias("_k"), F.col("start").alias("_s"), F.col("stop").alias("_e"))
    d = below.select(F.col("node_id").alias("_d"), F.col("region_key").alias("_k"), F.col("start").alias("_p"))
    if strategy == "region":
        return a.join(d, "_k").where((F.col("_s") < F.col("_p")) & (F.col("_p") <= F.col("_e"))).select("_a", "_d")
    both = a.select("_k", F.col("_s").alias("at"), F.col("_e").alias("end"), F.col("_a").alias("node"), F.lit(0).alias("side")).unionByName(d.select("_k", F.col("_p").alias("at"), F.col("_p").alias("end"), F.col("_d").alias("node"), F.lit(1).alias("side")))
    # a node on both sides must not meet itself: descendants come first at equal places
    ordered = both.where("_k is not null").repartition("_k").sortWithinPartitions("_k", "at", F.desc("side"))

    def merge(batches):
        import pyarrow as pa

        key, stack = None, []
        for b in batches:
            left, right = [], []
            for k, at, end, node, side in zip(*(c.to_pylist() for c in b.columns)):
                if k != key:
                    key, stack = k, []
                while stack and stack[-1][0] < at:
                    stack.pop()
                if side:
                    left += [a for _, a in stack]
                    right += [node] * len(stack)
                else:
                    stack.append((end, node))
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["_a", "_d"])

    return ordered.mapInArrow(merge, "_a long, _d long")


def match_linear(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """The nodes that end a linear path. No join: label paths are tested, values of inner steps are not."""
    if any(n.tests for n in pattern.nodes[:-1]):
        last = len(pattern.nodes) - 1
        ids = match_regular(nodes, pattern).select(F.col(f"q{last}").alias("node_id")).distinct()
        return nodes.join(ids, "node_id", "left_semi")
    return stream(nodes, pattern.nodes[-1]).where(F.col("label_path").rlike(path_regex(list(pattern.nodes)))) if pattern.nodes[-1].parent is not None or pattern.nodes[-1].axis == DESCENDANT else stream(nodes, pattern.nodes[-1])


def count_linear(summary: DataFrame, pattern: TwigPattern, count: str = "nodes") -> DataFrame:
    """The same count from the path summary alone; 'embeddings' counts the ways to lay the steps on each path."""
    steps = list(pattern.nodes)
    hit = summary.where(F.col("label_path").rlike(path_regex(steps)))
    if count == "nodes":
        return hit.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("answer"))
    ways = F.udf(lambda p: embeddings_on_path(p[1:].split("/"), steps), "long")
    return hit.agg(F.coalesce(F.sum(F.col("n") * ways("label_path")), F.lit(0)).cast("long").alias("answer"))


def _with_branches(nodes: DataFrame, pattern: TwigPattern, node: Node) -> DataFrame:
    """Nodes that bind ``node`` and have a witness for each branch below it (not counting the trunk)."""
    out = stream(nodes, node)
    for child in pattern.children(node.qid):
        if not child.trunk:
            witness = _up(_with_branches(nodes, pattern, child), child.axis).select("up")
            out = out.join(witness, out["node_id"] == witness["up"], "left_semi")
    return out


def match_existential(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Distinct nodes of the output step for which every branch has a witness."""
    current = None
    for n in pattern.trunk:
        here = _with_branches(nodes, pattern, n)
        if current is not None:
            ok = _up(here, n.axis).select("node_id", "up").join(current.select(F.col("node_id").alias("up")), "up", "left_semi").select("node_id").distinct()
            here = here.join(ok, "node_id", "left_semi")
        current = here
    return current


def match_negated(nodes: DataFrame, pattern: TwigPattern, without: TwigPattern) -> DataFrame:
    """Nodes of ``pattern``'s output that are not among those of ``without``."""
    keep = match_existential(nodes, pattern)
    return keep.join(match_existential(nodes, without).select("node_id"), "node_id", "left_anti")


def count_regular(nodes: DataFrame, pattern: TwigPattern, value: int | None = None, by: list[str] = ()) -> DataFrame:
    """The number of matches without listing them: each edge sums the counts of a node's children or descendants,
    branches multiply. With ``value`` also the sum of that pattern node's numbers over all matches."""

    def weigh(node: Node) -> DataFrame:
        own = F.coalesce("num", F.lit(0.0)) if node.qid == value else F.lit(None).cast("double")
        df = stream(nodes, node).select("node_id", "parent_id", "anc", *by, F.lit(1.0).alias("_n"), own.alias("_v"))
        for child in pattern.children(node.qid):
            sums = _up(weigh(child), child.axis).groupBy(F.col("up").alias("node_id")).agg(F.sum("_n").alias("_cn"), F.sum("_v").alias("_cv"))
            both = F.when(F.col("_v").isNotNull(), F.col("_v") * F.col("_cn")).when(F.col("_cv").isNotNull(), F.col("_n") * F.col("_cv"))
            df = df.join(sums, "node_id").select("node_id", "parent_id", "anc", *by, (F.col("_n") * F.col("_cn")).alias("_n2"), both.alias("_v2")).withColumnsRenamed({"_n2": "_n", "_v2": "_v"})
        return df

    total = weigh(pattern.nodes[0])
    return total.groupBy(*by).agg(F.coalesce(F.sum("_n"), F.lit(0.0)).alias("answer"), F.sum("_v").alias("total"))


def evaluate(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Answers by the pattern's kind: nodes for linear and existential patterns, tuples for regular ones."""
    return {LINEAR: match_linear, EXISTENTIAL: match_existential, REGULAR: match_regular}[pattern.kind](nodes, pattern)


def true_size(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """One row: the exact result size."""
    if pattern.kind == REGULAR:
        return count_regular(nodes, pattern).select(F.col("answer").cast("long").alias("answer"))
    return evaluate(nodes, pattern).agg(F.count("*").alias("answer"))


def match_by_paths(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """A twig whose branches hang on one trunk node by child steps, from leaf streams alone: each branch is a
    linear path, and branches meet in the ancestor that their label path fixes."""
    out = None
    for leaf in pattern.leaves:
        steps, n = [], leaf
        while n is not None:
            steps.insert(0, n)
            n = pattern.nodes[n.parent] if n.parent is not None else None
        depth = 0
        for back in reversed(steps[1:]):
            if back.axis == DESCENDANT:
                raise ValueError("a descendant step below the branching node leaves the ancestor open")
            depth += 1
            if len(pattern.children(back.parent)) > 1:
                break
        hits = stream(nodes, leaf).where(F.col("label_path").rlike(path_regex(steps)))
        hits = hits.select(F.get("anc", F.size("anc") - 1 - depth).alias("_meet"), F.col("node_id").alias(f"q{leaf.qid}"))
        out = hits if out is None else out.join(hits, "_meet")
    return out.withColumnRenamed("_meet", "meet")


def match_ordered(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Matches of a regular twig whose branches follow each other in document order, as the pattern lists them.
    nodes need regions (``label_regions``); places are compared inside one region key."""
    out = match_regular(nodes, pattern)
    place = nodes.select("node_id", "region_key", "start")
    for parent in pattern.nodes:
        kids = pattern.children(parent.qid)
        for a, b in zip(kids, kids[1:]):
            left = place.select(F.col("node_id").alias(f"q{a.qid}"), F.col("region_key").alias("_ka"), F.col("start").alias("_sa"))
            right = place.select(F.col("node_id").alias(f"q{b.qid}"), F.col("region_key").alias("_kb"), F.col("start").alias("_sb"))
            out = out.join(left, f"q{a.qid}").join(right, f"q{b.qid}").where("_ka = _kb and _sa < _sb").drop("_ka", "_kb", "_sa", "_sb")
    return out.select(*sorted(out.columns))
