"""Accuracy and cost measures, and the comparison of the three methods over workloads and budgets."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import statistics as S
from ..model import cut, path_summary
from ..plans.descent import ROOT
from ..plans.pattern import EXISTENTIAL, LINEAR, REGULAR, TwigPattern, UnsupportedPattern, parse_twig
from . import cluster, kernel
from .estimate import estimate
from .local import LocalTree, scale_sizes
from .match import count_regular, true_size
from .sample import NODE_BYTES, fraction_from_budget, plan_for, plan_table, small, subtree_sample, subtree_samples
from .workload import Query, Source, branch_table, gen_workloads

METHODS = ("subtree sampling", "cluster synopsis", "kernel synopsis")
RESULT = "dataset string, grp string, set_no int, qid int, kind string, pattern string, method string, budget_kb double, true_size double, estimate double, supported boolean"


#: A pattern of each class on a tree of users and their events, by axis and kind.
CLASSES = {
    ("child", LINEAR): "//user/purchase", ("child", EXISTENTIAL): "//user[purchase]/error", ("child", REGULAR): "//user[purchase][error]",
    ("descendant", LINEAR): "/log//purchase", ("descendant", EXISTENTIAL): "//user[.//purchase]//error", ("descendant", REGULAR): "//user[.//purchase][.//error]",
}


def capabilities(nodes: DataFrame, f="0.5", seed: int = 42) -> DataFrame:
    """(method, axis, kind, supported, true_size): the classes of queries that each method covers, found by asking it
    for a pattern of the class, and the pattern's true size. nodes: users and their events (``CLASSES``)."""
    sample, stable, graph = subtree_sample(nodes, f, seed), cluster.build_stable(nodes), kernel.build_kernel(nodes)
    ask = {METHODS[0]: lambda p: estimate(sample, p).first()["est"], METHODS[1]: lambda p: cluster.estimate_cluster(stable, p), METHODS[2]: lambda p: kernel.estimate_kernel(graph, p)}
    rows = []
    for (axis, kind), text in CLASSES.items():
        p = parse_twig(text, kind)
        size = true_size(nodes, p).first()[0]
        for method in METHODS:
            try:
                ok = ask[method](p) is not None
            except UnsupportedPattern:
                ok = False
            rows.append((method, axis, kind, ok, size))
    return nodes.sparkSession.createDataFrame(rows, "method string, axis string, kind string, supported boolean, true_size long")


def uncertainty_support(nodes: DataFrame, f="0.5", seed: int = 42) -> DataFrame:
    """(method, intervals, lo, hi): which methods tell how sure they are, by what they return for a path on a tree of
    users and their events: a row with intervals, of which the normal one is given, or a bare number."""
    p = parse_twig(CLASSES["child", LINEAR], LINEAR)
    found = {
        METHODS[0]: estimate(subtree_sample(nodes, f, seed), p).first(),
        METHODS[1]: cluster.estimate_cluster(cluster.build_stable(nodes), p),
        METHODS[2]: kernel.estimate_kernel(kernel.build_kernel(nodes), p),
    }
    ends = {method: (None, None) if isinstance(r, float) else tuple(r["normal"][e] for e in ("lo", "hi")) for method, r in found.items()}
    return nodes.sparkSession.createDataFrame([(m, lo is not None, lo, hi) for m, (lo, hi) in ends.items()], "method string, intervals boolean, lo double, hi double")


def relative_error(results: DataFrame, *by: str) -> DataFrame:
    """Mean absolute relative error in percent over the supported queries, with median, 90th percentile, mean
    q-error and the share of zero estimates."""
    ok = results.where("supported and true_size > 0").withColumn("error", S.relative_error(F.col("true_size"), F.col("estimate")))
    return ok.groupBy(*by).agg(
        F.count("*").alias("queries"), F.avg("error").alias("mean_error"), F.percentile_approx("error", 0.5, 1000).alias("median_error"), F.percentile_approx("error", 0.9, 1000).alias("p90_error"),
        F.avg(S.q_error(F.col("true_size"), F.col("estimate"))).alias("mean_q_error"), F.avg((F.col("estimate") == 0).cast("int")).alias("zero_share"),
    )


def error_cube(results: DataFrame) -> DataFrame:
    """The mean error over all combinations of dataset, group, set, method and budget."""
    ok = results.where("supported").withColumn("error", S.relative_error(F.col("true_size"), F.col("estimate")))
    return ok.cube("dataset", "grp", "set_no", "method").agg(F.avg("error").alias("mean_error"), F.count("*").alias("queries"), F.grouping_id().alias("grouping"))


def error_vs_budget(results: DataFrame) -> DataFrame:
    """Slope of the mean error of subtree sampling against the logarithm of the budget: below 0 if more room helps."""
    by = relative_error(results.where(F.col("method") == METHODS[0]), "dataset", "grp", "set_no", "budget_kb")
    return by.groupBy("dataset", "grp", "set_no").agg(F.regr_slope(F.col("mean_error"), F.log("budget_kb")).alias("slope"), F.count("*").alias("budgets"))


def timed(build: Callable) -> tuple[object, float]:
    """The result of ``build`` and the seconds it took; loading is not part of it if the data are cached."""
    start = time.perf_counter()
    out = build()
    return out, time.perf_counter() - start


def compare(nodes: DataFrame, dataset: str, sets: tuple = (("simple", 1), ("simple", 2), ("complex", 1), ("complex", 2)), budgets_kb: tuple[float, ...] = (25, 50, 100), k: int | dict = 100, seed: int = 42, methods: tuple[str, ...] = METHODS, kernel_kb: tuple[float, ...] | None = None) -> DataFrame:
    """Runs the workloads of a dataset on all methods and budgets; one row for each query, method and budget. k: the
    size of all sets, or by (group, set), such as ``workload.SET_SIZES['flat']``. kernel_kb: the kernel synopsis's
    own budgets."""
    spark = nodes.sparkSession
    sizes = k if isinstance(k, dict) else {s: k for s in sets}
    source = Source(nodes, seed, draws=40 * max(sizes.values()))
    queries: list[Query] = gen_workloads(source, {s: sizes[s] for s in sets}, seed)
    size = nodes.count() * NODE_BYTES
    rows: list[tuple] = []

    def put(method: str, budget: float, guess: Callable[[TwigPattern], float]) -> None:
        for q in queries:
            try:
                e, ok = float(guess(q.pattern)), True
            except UnsupportedPattern:
                e, ok = None, False
            rows.append((dataset, q.group, q.set_no, q.qid, q.pattern.kind, q.pattern.text, method, float(budget), float(q.true_size), e, ok))

    stable = cluster.build_stable(nodes) if METHODS[1] in methods else None
    graph = kernel.build_kernel(nodes) if METHODS[2] in methods else None
    summary = path_summary(nodes)
    branches = branch_table(nodes) if graph is not None else []
    merged = dict(zip(budgets_kb, cluster.compress_each(stable, [int(b * 1000) for b in budgets_kb]))) if stable is not None else {}
    stable = None  # far larger than what is left of it
    for budget in sorted({*budgets_kb, *(kernel_kb or ())}):
        if graph is not None and (kernel_kb is None or budget in kernel_kb):
            fixed = kernel.correct(graph, summary, int(budget * 1000), branches=branches)
            put(METHODS[2], budget, lambda p, s=fixed: kernel.estimate_kernel(s, p))
        if budget not in budgets_kb:
            continue
        if METHODS[0] in methods:
            drawn = subtree_sample(nodes, fraction_from_budget(budget * 1000, size), seed)
            tree = LocalTree(drawn.nodes)
            put(METHODS[0], budget, lambda p, t=tree, d=drawn: scale_sizes(t.span_sizes(p), d.n, d.m))
        if budget in merged:
            put(METHODS[1], budget, lambda p, s=merged[budget]: cluster.estimate_cluster(s, p))
    return spark.createDataFrame(rows, RESULT)


def construction_times(spark: SparkSession, trees: dict[str, DataFrame], budgets_kb: tuple[float, ...] = (25, 50, 100)) -> DataFrame:
    """(dataset, method, seconds, nodes, nodes_per_second, bytes): building each synopsis, as the total over the
    budgets; trees are loaded (into a table of the shared folder) first. bytes: of the largest. What does not depend on
    the budget is done once for all of a method's budgets."""
    budgets = [int(kb * 1000) for kb in budgets_kb]
    rows = []
    for name, tree in trees.items():
        nodes = cut(tree)
        n = nodes.count()

        def draw() -> int:
            drawn = subtree_samples(nodes, [fraction_from_budget(b, n * NODE_BYTES) for b in budgets])
            return max(s.nodes.count() for s in drawn) * NODE_BYTES

        def merge() -> int:
            return max(s.size_bytes for s in cluster.compress_each(cluster.build_stable(nodes), budgets))

        def unfold() -> int:
            summary, families = path_summary(nodes).collect(), kernel.family_counts(nodes).collect()
            branches = [(r["label_path"], r["b"], r["c"], r["size"]) for r in families if r["b"] != r["c"]]
            truth = {r["label_path"]: r["n"] for r in summary}
            return max(s.size_bytes for s in kernel.correct_each(kernel.kernel_of(summary, families), truth, budgets, branches=branches))

        for method, build in zip(METHODS, (draw, merge, unfold)):
            size, s = timed(build)
            rows.append((name, method, s, n, n / s, size))
    return spark.createDataFrame(rows, "dataset string, method string, seconds double, nodes long, nodes_per_second double, bytes long")


def subtree_counts(nodes: DataFrame, pattern: TwigPattern, f, **variants) -> tuple[object, DataFrame]:
    """The plan, and (gid, root, y) for all subtrees of sampled groups: matches inside each subtree."""
    plan = plan_for(nodes, f, **variants)
    marked = nodes.join(small(plan_table(nodes.sparkSession, plan), len(plan.decisions)), "label_path").where("gid is not null")
    marked = marked.withColumn("root", F.get("anc", F.col("root_level")))
    counts = count_regular(marked, pattern, by=["root"]).select("root", F.col("answer").alias("y"))
    roots = marked.where(F.col("decision") == ROOT).select("gid", F.col("node_id").alias("root"))
    return plan, roots.join(counts, "root", "left").select("gid", "root", F.coalesce("y", F.lit(0.0)).alias("y"))


def monte_carlo(nodes: DataFrame, pattern: TwigPattern, f, seeds: range, p: float = 0.95, **variants) -> DataFrame:
    """(seed, est, var, true_size): estimates over many draws, for patterns inside one subtree. Each draw is the one
    that ``subtree_sample`` would make; the subtrees' counts are taken once. The driver gets one row for each draw."""
    spark = nodes.sparkSession
    plan, counts = subtree_counts(nodes, pattern, f, **variants)
    counts = cut(counts)
    true = counts.agg(F.coalesce(F.sum("y"), F.lit(0.0))).first()[0]
    pairs = [(seed, g.gid) for seed in seeds for g in plan.groups]
    parts = _drawn_parts(counts, plan, pairs)
    have = parts.groupBy("seed", "gid").agg(F.sum("c").alias("c"), F.sum(F.when(F.col("key").isNull(), F.col("c")).otherwise(0)).alias("sure")).collect()
    size = {g.gid: g.m for g in plan.groups}
    fine = {(r["seed"], r["gid"]) for r in have if r["sure"] <= size[r["gid"]] <= r["c"]}
    if bad := [x for x in pairs if x not in fine]:  # next to impossible: ranked in full
        keep = spark.createDataFrame(bad, "seed int, gid int")
        parts = parts.join(F.broadcast(keep), ["seed", "gid"], "left_anti").unionByName(_drawn_parts(counts, plan, bad, full=True))
    m_of = small(spark.createDataFrame(list(size.items()), "gid int, m long"), len(size))
    upto = F.sum("c").over(Window.partitionBy("seed", "gid").orderBy(F.asc_nulls_first("key"), "root").rowsBetween(Window.unboundedPreceding, 0))
    drawn = parts.join(m_of, "gid").withColumn("upto", upto).where(F.col("upto") <= F.col("m"))
    sums = {r["seed"]: r for r in drawn.groupBy("seed").agg(F.sum("y").alias("y"), F.sum("yy").alias("yy"), F.max("most").alias("most")).collect()}
    n, m = plan.n, plan.m
    out = []
    for seed in seeds:
        total, squares, most = (sums[seed][c] for c in ("y", "yy", "most")) if seed in sums else (0.0, 0.0, 0.0)
        s2 = max(0.0, (squares - total * total / m) / (m - 1)) if m > 1 else None
        var = 0.0 if n == m else n * n * s2 / m * (1 - m / n) if s2 is not None else None
        out.append((seed, total * n / m, var, true, most, n, m))
    return spark.createDataFrame(out, "seed int, est double, var double, true_size double, most double, n long, m long")


def _drawn_parts(counts: DataFrame, plan, pairs: list[tuple[int, int]], full: bool = False) -> DataFrame:
    """(seed, gid, key, root, c, y, yy, most) for each draw: what lies well below the expected m-th smallest key as one
    row without a key, what lies around it as a row for each subtree. What lies well above is not in the draw."""
    bound = {}
    for g in plan.groups:
        room = 6 * g.m**0.5 + 30
        low, high = (g.m - room) / g.n, (g.m + room) / g.n
        hexed = lambda share: f"{int(share * 16**15):015x}"
        bound[g.gid] = ("" if full or low <= 0 else hexed(low), "g" if full or high >= 1 else hexed(high))  # no key is below '', all are below 'g'
    by_group: dict[int, list[int]] = {}
    for seed, gid in pairs:
        by_group.setdefault(gid, []).append(seed)
    table = counts.sparkSession.createDataFrame([(gid, seeds, *bound[gid]) for gid, seeds in by_group.items()], "gid int, seeds array<int>, low string, high string")
    each = counts.join(small(table, len(by_group)), "gid").select("gid", "root", "y", "low", "high", F.explode("seeds").alias("seed"))
    each = each.withColumn("key", F.md5(F.concat(F.col("seed").cast("string"), F.lit(":"), F.col("root").cast("string")))).where("key < high")
    near = F.col("key") >= F.col("low")
    return cut(each.groupBy("seed", "gid", F.when(near, F.col("key")).alias("key"), F.when(near, F.col("root")).alias("root")).agg(F.count("*").alias("c"), F.sum("y").alias("y"), F.sum(F.col("y") * F.col("y")).alias("yy"), F.max("y").alias("most")))


def coverage(runs: DataFrame, p: float = 0.95) -> DataFrame:
    """Share of runs whose interval holds the true size, and bias and spread of the estimates."""
    t = F.col("true_size")
    inside = lambda i: F.avg(((i["lo"] <= t) & (t <= i["hi"])).cast("int"))
    return runs.agg(
        F.count("*").alias("runs"), F.avg("est").alias("mean_est"), F.max("true_size").alias("true_size"), F.stddev_samp("est").alias("sd_est"), F.sqrt(F.avg("var")).alias("mean_sd"),
        F.avg(S.relative_error(t, F.col("est"))).alias("mean_error"),
        inside(S.interval_normal(F.col("est"), F.col("var"), p)).alias("normal"), inside(S.interval_chebyshev(F.col("est"), F.col("var"), p)).alias("chebyshev"),
        inside(S.interval_bounded(F.col("est"), 0.0, F.col("most"), F.col("m"), F.col("n"), p)).alias("bounded"),
    )

