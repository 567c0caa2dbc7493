"""Estimates from a sample tree: sizes, sums and averages with variances and intervals, in one lazy plan over the sample."""

from __future__ import annotations

from functools import reduce
from itertools import combinations as combinations_of

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import statistics as S
from ..plans.pattern import EXISTENTIAL, LINEAR, REGULAR, Node, TwigPattern, path_regex
from .match import _up, match_linear, match_regular, stream
from .sample import SampleTree


def _touched(pattern: TwigPattern) -> Column:
    """The distinct drawn subtrees of a match, sorted."""
    return F.array_sort(F.array_distinct(F.filter(F.array(*(F.col(f"r{n.qid}") for n in pattern.nodes)), lambda x: x.isNotNull())))


def answers(sample: SampleTree, pattern: TwigPattern, value: int | None = None) -> DataFrame:
    """(spans, v): for each answer found in the sample, the subtrees it touches and a value. An answer of an
    existential pattern counts once, with the fewest subtrees over its witnesses."""
    one = F.when(F.col("group_root").isNotNull(), F.array(F.struct("gid", "group_root"))).otherwise(F.array().cast("array<struct<gid:int,group_root:bigint>>"))
    if pattern.kind == LINEAR:
        return match_linear(sample.nodes, pattern).select(one.alias("spans"), F.col("num").alias("v"))
    if value is None and pattern.kind == EXISTENTIAL:
        value = pattern.output
    found = match_regular(sample.nodes, pattern, value).withColumn("spans", _touched(pattern))
    v = F.col("v") if value is not None else F.lit(None).cast("double")
    if pattern.kind == EXISTENTIAL:
        best = F.min(F.struct(F.size("spans").alias("i"), F.col("spans").alias("spans")))
        found = found.groupBy(f"q{pattern.output}").agg(best.alias("b"), F.first("v").alias("v"))
        return found.select(F.col("b.spans").alias("spans"), "v")
    return found.select("spans", v.alias("v"))


def approx_matches(sample: SampleTree, pattern: TwigPattern) -> DataFrame:
    """Answers themselves instead of their number: the answers found in the sample (q0, q1, ...; an existential
    pattern's output node), the number ``i`` of drawn subtrees each touches, and ``weight``, how many answers of the
    whole tree it stands for."""
    one = F.when(F.col("group_root").isNotNull(), 1).otherwise(0)
    if pattern.kind == LINEAR:
        found = match_linear(sample.nodes, pattern).select(F.col("node_id").alias(f"q{pattern.output}"), one.alias("i"))
    else:
        found = match_regular(sample.nodes, pattern).withColumn("i", F.size(_touched(pattern)))
        if pattern.kind == EXISTENTIAL:
            found = found.groupBy(f"q{pattern.output}").agg(F.min("i").alias("i"))
        else:
            found = found.select(*(f"q{n.qid}" for n in pattern.nodes), "i")
    return found.withColumn("weight", S.binomial_ratio(sample.n, sample.m, F.col("i")))


def reachable_groups(sample: SampleTree, pattern: TwigPattern) -> list:
    """The sampled groups below whose label paths a branch of the pattern can end, whatever was drawn."""
    import re

    gids: set[int] = set()
    for leaf in pattern.leaves:
        steps, n = [], leaf
        while n is not None:
            steps.insert(0, n)
            n = pattern.nodes[n.parent] if n.parent is not None else None
        hit = re.compile(path_regex(steps))
        gids |= {gid for path, _, gid, _ in sample.plan.decisions if gid is not None and hit.fullmatch(path)}
    return [g for g in sample.plan.groups if g.gid in gids]


def combinations(found: DataFrame) -> DataFrame:
    """(spans, i, y, v, vv): answers and values for each combination of subtrees."""
    return found.groupBy("spans").agg(F.count("*").cast("double").alias("y"), F.sum("v").alias("v")).withColumn("i", F.size("spans"))


def span_counts(sample: SampleTree, pattern: TwigPattern) -> DataFrame:
    """(i, y): answers by the number of subtrees they span. Regular twigs of two or three chains below one trunk node
    are counted without listing their matches, whose number is the product of the branches' below a kept node."""
    hosts = [n for n in pattern.trunk if len(pattern.children(n.qid)) > 1]
    branches = [_chain(pattern, c) for c in pattern.children(hosts[0].qid)] if len(hosts) == 1 else []
    if pattern.kind == REGULAR and len(branches) in (2, 3) and all(branches):
        return _span_sums(sample, pattern, hosts[0], branches)
    return combinations(answers(sample, pattern)).groupBy("i").agg(F.sum("y").cast("long").alias("y"))


def _chain(pattern: TwigPattern, node: Node) -> list[Node]:
    """The nodes from ``node`` downwards; none if they branch."""
    out = [node]
    while kids := pattern.children(out[-1].qid):
        if len(kids) > 1:
            return []
        out.append(kids[0])
    return out


def _span_sums(sample: SampleTree, pattern: TwigPattern, host: Node, branches: list[list[Node]]) -> DataFrame:
    """The ends of each branch are summed by host and drawn subtree (null: above them). The combinations of one end
    of each branch that lie in 1, 2 or 3 subtrees follow from power sums over the subtrees of a host."""
    nodes, k = sample.nodes, len(branches)
    trunk = pattern.trunk[: pattern.trunk.index(host) + 1]
    ways = match_regular(nodes, TwigPattern("", LINEAR, tuple(trunk))).groupBy(F.col(f"q{host.qid}").alias("host")).agg(F.count("*").alias("w"), F.max(F.col(f"r{host.qid}").isNotNull()).alias("inside"))
    ends = None
    for b, chain in enumerate(branches):
        now = stream(nodes, chain[-1]).select("parent_id", "anc", F.col("gid").alias("g"), F.col("group_root").alias("r"), F.lit(1).cast("long").alias("c"))
        for below, step in zip(reversed(chain), reversed(chain[:-1])):
            sums = _up(now, below.axis).groupBy("up", "g", "r").agg(F.sum("c").alias("c"))
            now = stream(nodes, step).select("node_id", "parent_id", "anc").join(sums, F.col("node_id") == F.col("up")).select("parent_id", "anc", "g", "r", "c")
        here = _up(now, chain[0].axis).select(F.col("up").alias("host"), "g", "r", *(F.when(F.lit(j == b), F.col("c")).otherwise(0).alias(f"c{j}") for j in range(k)))
        ends = here if ends is None else ends.unionByName(here)
    by = ends.groupBy("host", "g", "r").agg(*(F.sum(f"c{j}").cast("decimal(38,0)").alias(f"c{j}") for j in range(k)))
    subsets = [s for size in range(1, k + 1) for s in combinations_of(range(k), size)]
    name = lambda s: "p" + "".join(map(str, s))
    times = lambda cols: reduce(lambda a, b: (a * b).cast("decimal(38,0)"), cols)
    drawn = F.col("r").isNotNull()
    power = [F.sum(F.when(drawn, times([F.col(f"c{j}") for j in s])).otherwise(0)).cast("decimal(38,0)").alias(name(s)) for s in subsets]
    kept = [F.sum(F.when(drawn, 0).otherwise(F.col(f"c{j}"))).cast("decimal(38,0)").alias(f"k{j}") for j in range(k)]
    at = by.groupBy("host").agg(*power, *kept).join(ways, "host")
    P = lambda *s: F.col(name(sorted(s)))
    spread = {i: F.lit(0).cast("decimal(38,0)") for i in range(k + 1)}
    for size in range(k + 1):
        for s in combinations_of(range(k), size):
            rest = [F.col(f"k{j}") for j in range(k) if j not in s]
            put = lambda i, c: spread.update({i: (spread[i] + times([c, *rest])).cast("decimal(38,0)")})  # noqa: E731, B023
            if size == 0:
                put(0, F.lit(1).cast("decimal(38,0)"))
            elif size == 1:
                put(1, P(*s))
            elif size == 2:
                put(1, P(*s))
                put(2, times([P(s[0]), P(s[1])]) - P(*s))
            else:
                a, b, c = s
                pairs = times([P(a, b), P(c)]) + times([P(a, c), P(b)]) + times([P(b, c), P(a)])
                put(1, P(a, b, c))
                put(2, (pairs - 3 * P(a, b, c)).cast("decimal(38,0)"))
                put(3, (times([P(a), P(b), P(c)]) - pairs + 2 * P(a, b, c)).cast("decimal(38,0)"))
    all_in_one = times([F.col(name([j])) for j in range(k)])
    one_of = [F.when(F.col("inside"), all_in_one if i == 1 else F.lit(0).cast("decimal(38,0)")).otherwise(spread[i]) for i in range(k + 1)]
    rows = at.select(F.posexplode(F.array(*(times([c, F.col("w").cast("decimal(38,0)")]) for c in one_of))).alias("i", "y"))
    return rows.where("y > 0").groupBy("i").agg(F.sum("y").cast("long").alias("y"))


def estimate(sample: SampleTree, pattern: TwigPattern, p: float = 0.95, value: int | None = None, pooling: str = "pooled", restrict: bool = False) -> DataFrame:
    """One row: est, its variance (a bound if several spans occur), the three intervals, n, m and whether the sample
    is large enough for the pattern and its variance is known. With ``value`` the sum of that node's numbers is
    estimated as well.

    pooling='pooled' takes all groups as one population; 'stratified' scales each answer by the groups it touches.
    Its variance adds those of the groups, so it holds for answers inside one subtree; where the sample has answers
    over several, variance and intervals are null and ``valid`` is false.
    restrict: only the groups that the pattern can reach by their label paths enter n and m; the draw has no say."""
    n, m = sample.n, sample.m
    found = combinations(answers(sample, pattern, value))
    if restrict and (used := reachable_groups(sample, pattern)):
        n, m = sum(g.n for g in used), sum(g.m for g in used)
    if pooling == "stratified":
        weight = F.lit(1.0)
        in_group = lambda gid: F.size(F.filter("spans", lambda s: s["gid"] == gid))
        for g in sample.plan.groups:
            weight = weight * S.binomial_ratio(g.n, g.m, in_group(g.gid))
        total = found.agg(F.coalesce(F.sum(F.col("y") * weight), F.lit(0.0)).alias("est"), F.sum(F.col("v") * weight).alias("est_sum"), F.coalesce(F.sum("y"), F.lit(0.0)).alias("y"))
        single = found.where("i = 1").select(F.col("spans")[0]["gid"].alias("gid"), "y").groupBy("gid").agg(F.sum("y").alias("y"), F.sum(F.col("y") * F.col("y")).alias("yy"), F.max("y").alias("hi"))
        groups = sample.groups().select("gid", F.col("n").alias("gn"), F.col("m").alias("gm"))
        each = single.join(F.broadcast(groups), "gid").select(S.variance_simple(F.col("gn"), F.col("gm"), F.col("y"), F.col("yy")).alias("v"), F.pow(F.col("gn") * F.col("hi"), 2).alias("s"), "gm")
        # a group of which one subtree was drawn has no variance, and so the sum has none
        var = each.agg(F.when(~F.coalesce(F.max(F.col("v").isNull()), F.lit(False)), F.coalesce(F.sum("v"), F.lit(0.0))).alias("v"), F.coalesce(F.sum(F.col("s") / F.col("gm")), F.lit(0.0)).alias("s"))
        alone = found.agg((F.coalesce(F.max("i"), F.lit(0)) <= 1).alias("alone"))
        row = total.withColumn("alone", alone.scalar()).withColumn("var", F.when(F.col("alone"), var.select("v").scalar())).withColumn("squares", F.when(F.col("alone"), var.select("s").scalar()))
        row = row.withColumn("bounded", S.interval_bounded_strata(F.col("est"), F.col("squares"), p))
    else:
        by = found.groupBy("i").agg(F.sum("y").alias("y"), F.sum(F.col("y") * F.col("y")).alias("yy"), F.sum("v").alias("v"), F.count("*").alias("k"), F.min("y").alias("lo"), F.max("y").alias("hi"))
        ratio = S.binomial_ratio(n, m, F.col("i"))
        var_i = S.variance_of_span(n, m, F.col("i"), F.col("y"), F.col("yy"))
        one = F.col("i") == 1
        # subtrees without an answer count as zeros
        low = F.when(F.max(F.when(one, F.col("k"))) >= m, F.min(F.when(one, F.col("lo")))).otherwise(F.lit(0.0))
        row = by.agg(
            F.coalesce(F.sum(F.col("y") * ratio), F.lit(0.0)).alias("est"),
            F.sum(F.col("v") * ratio).alias("est_sum"),
            F.coalesce(F.sum("y"), F.lit(0.0)).alias("y"),
            F.coalesce(F.pow(F.sum(F.sqrt(var_i)), 2), F.lit(0.0)).alias("var"),
            F.coalesce(low, F.lit(0.0)).alias("least"),
            F.coalesce(F.max(F.when(one, F.col("hi"))), F.lit(0.0)).alias("most"),
        )
        row = row.withColumn("alone", F.lit(True)).withColumn("bounded", S.interval_bounded(F.col("est"), F.col("least"), F.col("most"), m, n, p))
    valid = F.lit(m >= pattern.max_span or pattern.kind == LINEAR) & F.col("alone")
    est, v = F.col("est"), F.col("var")
    return row.select(
        "est", "est_sum", F.try_divide("est_sum", "est").alias("est_avg"), F.col("y").cast("long").alias("y"), F.lit(n).cast("long").alias("n"), F.lit(m).cast("long").alias("m"), valid.alias("valid"),
        "var", F.sqrt("var").alias("sd"), F.lit(m > 30).alias("clt_ok"),
        S.interval_normal(est, v, p).alias("normal"), S.interval_chebyshev(est, v, p).alias("chebyshev"),
        "bounded",
    )


def estimate_simple(sample: SampleTree, pattern: TwigPattern) -> DataFrame:
    """For patterns whose answers lie in one subtree: n/m times the count, and its variance."""
    n, m = sample.n, sample.m
    found = combinations(answers(sample, pattern))
    y, kept = F.sum(F.when(F.col("i") == 1, F.col("y"))), F.sum(F.when(F.col("i") == 0, F.col("y")))
    yy = F.sum(F.when(F.col("i") == 1, F.col("y") * F.col("y")))
    zero = F.lit(0.0)
    row = found.agg(F.coalesce(y, zero).alias("y"), F.coalesce(yy, zero).alias("yy"), F.coalesce(kept, zero).alias("kept"))
    return row.select((F.col("kept") + F.col("y") * F.lit(n / m if m else 0.0)).alias("est"), S.variance_simple(n, m, F.col("y"), F.col("yy")).alias("var"))


def selectivity(est: Column, base: Column) -> Column:
    return F.try_divide(est, base)


def naive_estimate(drawn: DataFrame, sizes: dict[str, tuple[int, int]], pattern: TwigPattern) -> DataFrame:
    """From nodes drawn one by one: matches all of whose nodes were drawn, scaled by each tag's fraction (with
    falling factorials where a tag occurs several times)."""
    seen: dict[str, int] = {}
    scale = 1.0
    for node in pattern.nodes:
        n, m = sizes.get(node.tag, (0, 0))
        k = seen.get(node.tag, 0)
        scale = scale * (n - k) / (m - k) if m > k else 0.0
        seen[node.tag] = k + 1
    return match_regular(drawn, pattern).agg(F.count("*").alias("y")).select("y", (F.col("y") * F.lit(float(scale))).alias("est"))
