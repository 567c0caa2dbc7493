from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from treesample.functions import statistics as S
from treesample.model import nodes_of, path_summary, tree_stats, validate
from treesample.operators import cluster, estimate, kernel, match, measure
from treesample.operators.local import LocalTree, scale
from treesample.operators.sample import SampleTree, load_sample, plan_for, save_sample, srswor, subtree_sample, subtree_samples
from treesample.operators.workload import Source, gen_workload
from treesample.plans.descent import Group, Plan
from treesample.plans.pattern import UnsupportedPattern, parse_twig
from treesample.sources import markup, relational


def small_tree(spark, edges):
    """edges: (id, parent, tag)"""
    up = {i: p for i, p, _ in edges}
    tag = {i: t for i, _, t in edges}
    rows = []
    for i in up:
        chain = [i]
        while up[chain[0]] is not None:
            chain.insert(0, up[chain[0]])
        rows.append((i, tag[i], chain, [tag[c] for c in chain]))
    return nodes_of(spark.createDataFrame(rows, "node_id long, tag string, anc array<long>, anc_tags array<string>"))


@pytest.fixture(scope="module")
def wide(spark, sf):
    return relational.tree_wide(spark, sf).cache()


@pytest.fixture(scope="module")
def pages(spark, sf):
    return markup.tree_pages(spark, sf).cache()


def one(df):
    return df.first()[0]


def test_trees_are_sound(spark, sf, wide, pages):
    for t in (wide, pages, relational.tree_docs(spark, sf), relational.tree_market(spark, sf)):
        assert not any(validate(t).values())
    s = tree_stats(pages.where("level >= 2")).first()
    assert (s["elements"], s["depth"], s["paths"]) == (1801, 20, 36)  # html stands at level 2


def test_auction_example(spark):
    edges = [(0, None, "site"), (1, 0, "auction")] + [(10 + i, 1, "bidder") for i in range(4)] + [(20 + i, 1, "item") for i in range(6)]
    t = small_tree(spark, edges)
    assert one(match.true_size(t, parse_twig("//auction[bidder][item]"))) == 24
    assert one(match.true_size(t, parse_twig("//auction[bidder]/item", "existential"))) == 6
    assert match.match_regular(t, parse_twig("//auction[bidder][item]")).count() == 24


def test_true_sizes(wide, pages):
    want = [(wide, "//order[line_R][line_N]", None, 2783), (wide, "//order[/line_R]/line_N", "existential", 1513), (wide, "//order[line_R][line_N][line_A]", None, 3443)]
    want += [(pages, "//b/p", None, 369), (pages, "//p//p", None, 369), (pages, "//article//b//br", None, 85), (pages, "//p[.//br][.//p]", None, 1650), (pages, "//body[.//a][.//p]", None, 2326)]
    for t, text, kind, n in want:
        assert one(match.true_size(t, parse_twig(text, kind))) == n, text
    local = LocalTree(pages)
    for text in ("//p//p", "//p[.//br][.//p]", "//b[br][p]"):
        assert local.size(parse_twig(text)) == one(match.true_size(pages, parse_twig(text)))


def test_flagship_estimate(wide):
    s = subtree_sample(wide, "0.1", 42)
    r = estimate.estimate(s, parse_twig("//order[line_R][line_N]")).first()
    assert (s.n, s.m, r["y"]) == (1860, 186, 257) and r["est"] == pytest.approx(2570)
    assert r["sd"] == pytest.approx(306.75, abs=0.01)
    half = [r[k]["hi"] - r["est"] for k in ("normal", "chebyshev", "bounded")]
    assert half == pytest.approx([601.22, 1371.84, 2778.3], abs=0.1)
    assert scale(LocalTree(s.nodes).answers(parse_twig("//order[line_R][line_N]")), s.n, s.m) == pytest.approx(2570)


def test_sample_invariants(spark, wide, tmp_path):
    s = subtree_sample(wide, "0.1", 7)
    assert s.nodes.select(wide.columns).exceptAll(wide).count() == 0
    ids = s.nodes.select(F.col("node_id").alias("parent_id"))
    assert s.nodes.where("parent_id is not null").join(ids, "parent_id", "left_anti").count() == 0
    drawn = s.nodes.where("node_id = group_root").groupBy("gid").count().collect()
    assert {r["gid"]: r["count"] for r in drawn} == {g.gid: g.m for g in s.plan.groups}
    again = subtree_sample(wide.repartition(7), "0.1", 7)
    assert again.nodes.select("node_id").exceptAll(s.nodes.select("node_id")).count() == 0
    larger = subtree_sample(wide, "0.2", 7)
    assert s.nodes.select("node_id").exceptAll(larger.nodes.select("node_id")).count() == 0
    save_sample(s, str(tmp_path / "s"))
    back = load_sample(spark, str(tmp_path / "s"))
    assert back.plan == s.plan and back.nodes.count() == s.nodes.count()
    full = estimate.estimate(subtree_sample(wide, 1, 7), parse_twig("//order[line_R][line_N]")).first()
    assert full["est"] == 2783 and full["var"] == 0


def test_prefiltered_draw_equals_full_ranking(spark):
    roots = spark.range(5000).select(F.lit(0).alias("gid"), F.col("id").alias("node_id"))
    a = srswor(roots, [(0, 5000, 40)], 3).collect()
    b = srswor(roots, [(0, 5000, 40)], 3, prefilter=False).collect()
    assert sorted(a) == sorted(b) and len(a) == 40


def _enumerate(spark, edges, group_tags, sizes, pattern):
    """Estimates over all samples of the given sizes from the groups of the given tags below the root."""
    t = LocalTree(small_tree(spark, edges))
    roots = [[i for i in t.by_tag[g]] for g in group_tags]
    n, m = sum(map(len, roots)), sum(sizes)
    out = []
    draws = [()]
    for r, k in zip(roots, sizes):
        draws = [d + c for d in draws for c in combinations(r, k)]
    for d in draws:
        keep = LocalTree.__new__(LocalTree)
        keep.node, keep.kids, keep.by_tag = {}, type(t.kids)(list), type(t.by_tag)(list)
        for i, row in t.node.items():
            top = i
            while t.node[top]["parent_id"] not in (None, 0):
                top = t.node[top]["parent_id"]
            if i == 0 or top in d:
                keep.node[i] = row | {"group_root": None if i == 0 else top}
                keep.kids[row["parent_id"]].append(i)
                keep.by_tag[row["tag"]].append(i)
        out.append(scale(keep.answers(pattern), n, m))
    return out, t.size(pattern)


def test_unbiased_over_all_samples(spark):
    edges = [(0, None, "a"), (1, 0, "b"), (2, 0, "b"), (3, 0, "b"), (4, 1, "c"), (5, 1, "d"), (6, 2, "d")]
    got, truth = _enumerate(spark, edges, ["b"], [2], parse_twig("//a[.//c][.//d]"))
    assert sorted(got) == pytest.approx([0, 1.5, 4.5]) and sum(got) / 3 == pytest.approx(truth) and truth == 2


def test_variance_formula_is_unbiased_for_single_subtrees(spark):
    ys, n, m = [0, 1, 1, 3, 5, 2], 6, 3
    rows = [(float(sum(c)), float(sum(x * x for x in c))) for c in combinations(ys, m)]
    df = spark.createDataFrame(rows, "y double, yy double")
    mean = df.select(F.avg(S.variance_simple(n, m, F.col("y"), F.col("yy")))).first()[0]
    same = df.select(F.avg(S.variance_of_span(n, m, 1, F.col("y"), F.col("yy")))).first()[0]
    ests = [y * n / m for y, _ in rows]
    true = sum((e - sum(ests) / len(ests)) ** 2 for e in ests) / len(ests)
    assert mean == pytest.approx(19.2) and true == pytest.approx(19.2) and same == pytest.approx(19.2)


def test_formula_edges(spark):
    row = spark.range(1).select(S.binomial_ratio(30_000, 300, 1), S.binomial_ratio(10, 1, 2), S.variance_of_span(9, 1, 1, F.lit(1.0), F.lit(1.0)), S.variance_of_span(3, 3, 1, F.lit(1.0), F.lit(1.0)), S.confidence_chebyshev(F.lit(1.0), F.lit(4.0)))
    assert list(row.first()) == [100.0, None, None, 0.0, 0.0]
    assert S.z_value(0.95) == pytest.approx(1.96, abs=1e-3)


def test_spans_across_kept_nodes(spark):
    plan = Plan(1, (Group(0, "x", 1, 4, 2, ()), Group(1, "y", 1, 4, 2, ())), ())
    t = small_tree(spark, [(0, None, "r"), (1, 0, "x"), (2, 0, "y"), (3, 1, "p"), (4, 2, "q"), (5, 2, "q")])
    s = SampleTree(t.withColumn("gid", F.when(F.col("level") > 0, (F.get("anc", F.lit(1)) - 1).cast("int"))).withColumn("group_root", F.get("anc", F.lit(1))), plan, 0)
    p = parse_twig("//r[.//p][.//q]")
    assert [tuple(r) for r in estimate.span_counts(s, p).collect()] == [(2, 2)]
    assert estimate.estimate(s, p).first()["est"] == pytest.approx(2 * 8 * 7 / (4 * 3))
    assert estimate.estimate(s, p, pooling="stratified").first()["est"] == pytest.approx(8)


def test_baselines_and_gates(spark, sf, wide, pages):
    stable = cluster.build_stable(wide)
    p = parse_twig("//order[line_R][line_N]")
    assert cluster.estimate_cluster(stable, p) == pytest.approx(2783)
    less = cluster.compress(stable, 1000)
    assert less.size_bytes <= 1000 and cluster.estimate_cluster(less, p) > 0
    graph = kernel.build_kernel(wide)
    assert kernel.estimate_kernel(graph, parse_twig("//order/line_R")) == pytest.approx(one(match.true_size(wide, parse_twig("//order/line_R"))))
    with pytest.raises(UnsupportedPattern):
        kernel.estimate_kernel(graph, p)
    with pytest.raises(UnsupportedPattern):
        cluster.estimate_cluster(stable, parse_twig("//shop[.//line_R]/part", "existential"))
    loop = small_tree(spark, [(0, None, "r"), (1, 0, "a"), (2, 1, "b"), (3, 2, "a"), (4, 3, "b"), (5, 0, "a")])
    assert not cluster.has_cycle(cluster.build_stable(loop)) and cluster.has_cycle(cluster.compress(cluster.build_stable(loop), 0))
    assert measure.capabilities(relational.tree_users(spark, sf)).where("supported").count() == 6 + 3 + 4


def test_workload_is_positive_and_exact(spark, pages):
    source, local = Source(pages), LocalTree(pages)
    for group, set_no in (("simple", 1), ("simple", 2), ("complex", 1), ("complex", 2)):
        queries = gen_workload(source, group, set_no, 6)
        assert queries
        for q in queries:
            assert q.true_size == local.size(q.pattern) > 0, q
            assert (q.pattern.axes == "descendant") == (set_no == 2)
            by_span = local.span_sizes(q.pattern)
            assert sum(by_span.values()) == q.true_size
    assert len({len(q.pattern.leaves) for q in gen_workload(source, "complex", 2, 40)}) == 2


def test_span_sizes_equal_listed_matches(spark, sf):
    """Counting by span without listing matches, on samples of which many matches join several subtrees."""
    t = relational.tree_market(spark, sf)
    for f, texts in (("0.3", ("//nation[customer][supplier]", "//region[.//customer][.//supplier][.//order]", "//nation[customer/order][supplier]", "//region[.//supplier]//customer", "//nation[supplier]/customer", "/world//customer/order")),):
        local = LocalTree(subtree_sample(t, f, 3).nodes)
        for text in texts:
            for kind in ("regular", "existential") if "[" in text else ("linear",):
                p = parse_twig(text, kind)
                want = {}
                for spans, y in local.answers(p).items():
                    want[len(spans)] = want.get(len(spans), 0) + y
                assert dict(local.span_sizes(p)) == want, (text, kind)


def test_spans_in_spark_are_counted_without_listing(spark, sf):
    """The counts equal those of listed matches; 60,000 branches of each kind below one kept node, of which a listing
    would have 3.6 billion pairs, are counted as well."""
    s = subtree_sample(relational.tree_market(spark, sf), "0.3", 3)
    local = LocalTree(s.nodes)
    for text in ("//nation[customer][supplier]", "//region[.//customer][.//supplier][.//order]", "/world//nation[customer/order][supplier]", "//customer[.//line_R][.//line_N]", "/world[region][.//customer]"):
        p = parse_twig(text, "regular")
        want = {}
        for spans, y in local.answers(p).items():
            want[len(spans)] = want.get(len(spans), 0) + y
        df = estimate.span_counts(s, p)
        assert {r["i"]: r["y"] for r in df.collect()} == want, text
        assert "q1#" not in df._jdf.queryExecution().optimizedPlan().toString() or text.startswith("/world//")
    ids = spark.range(120_000).select((F.col("id") + 10).alias("node_id"), F.when(F.col("id") % 2 == 0, "p").otherwise("q").alias("tag"), (F.col("id") % 3 + 1).alias("top"))
    below = ids.select("node_id", "tag", F.array(F.lit(0).cast("long"), "top", "node_id").alias("anc"), F.array(F.lit("r"), F.lit("x"), "tag").alias("anc_tags"))
    top = spark.createDataFrame([(0, "r", [0], ["r"])] + [(i, "x", [0, i], ["r", "x"]) for i in (1, 2, 3)], below.schema)
    t = nodes_of(top.unionByName(below)).withColumn("group_root", F.get("anc", F.lit(1))).withColumn("gid", F.when(F.col("level") > 0, 0).cast("int"))
    got = estimate.span_counts(SampleTree(t, Plan(1, (Group(0, "x", 1, 3, 3, ()),), ()), 0), parse_twig("//r[.//p][.//q]")).collect()
    assert {r["i"]: r["y"] for r in got} == {1: 3 * 20_000**2, 2: 6 * 20_000**2}


def test_cluster_budgets_in_one_run_and_shared_clusters(wide):
    """One run of merging gives what a run for each budget gives; clusters below many others are looked at once."""
    stable = cluster.build_stable(wide)
    budgets = [500, 2000, 1000]
    for b, got in zip(budgets, cluster.compress_each(stable, budgets)):
        alone = cluster.compress(stable, b)
        assert (got.tag, got.count, got.edges, got.root) == (alone.tag, alone.count, alone.edges, alone.root)
    name = lambda i, k: f"{i}.{k}"
    ids = [name(i, k) for i in range(40) for k in range(2)]
    edges = {name(i, k): {name(i + 1, j): (1.0, 1.0) for j in range(2)} if i < 39 else {} for i in range(40) for k in range(2)}
    ladder = cluster.ClusterSynopsis({c: "x" for c in ids}, {c: 1 for c in ids}, edges, name(0, 0))
    assert cluster.estimate_cluster(ladder, parse_twig("/x[" + "/".join(["x"] * 39) + "][x]")) == 2.0**40
    assert cluster.estimate_cluster(ladder, parse_twig("/x[" + "/".join(["x"] * 39) + "]/x", "existential")) == 2.0


def test_sets_of_queries_share_one_count(spark, pages):
    from treesample.operators.workload import gen_workloads

    sets = {("simple", 2): 9, ("complex", 1): 7}
    source = Source(pages)
    calls, sizes = [], source.sizes
    source.sizes = lambda c: calls.append(1) or sizes(c)
    got = gen_workloads(source, sets)
    assert len(calls) == 1 and got == [q for (g, n), k in sets.items() for q in gen_workload(Source(pages), g, n, k)]


def test_one_branch_corrections_help(wide):
    from treesample.model import path_summary
    from treesample.operators.workload import branch_table

    graph, summary, pairs = kernel.build_kernel(wide), path_summary(wide), branch_table(wide)
    queries = [(parse_twig(f"//{p.rpartition('/')[2]}[{b}]/{c}", "existential"), n) for p, b, c, n in pairs]
    error = lambda syn: sum(abs(kernel.estimate_kernel(syn, q) - n) / n for q, n in queries)
    paths, both = kernel.correct(graph, summary, 100_000), kernel.correct(graph, summary, 100_000, branches=pairs)
    assert queries and both.branches and error(both) == pytest.approx(0) and error(paths) > 0.01
    assert kernel.correct(graph, summary, 0, branches=pairs).branches == {}


def test_stratified_variance_over_all_samples(spark):
    """Two groups: the mean of the variance estimates is the true variance; answers over both groups have none."""
    edges = [(0, None, "r")] + [(i, 0, "x") for i in range(1, 5)] + [(i, 0, "y") for i in range(5, 9)]
    edges += [(10 + 10 * i + k, i, "p") for i, n in enumerate([0, 1, 3, 2, 2, 4, 0, 1, 5]) if i for k in range(n)]
    t = small_tree(spark, edges)
    plan = Plan(1, (Group(0, "x", 1, 4, 2, ("/r/x",)), Group(1, "y", 1, 4, 2, ("/r/y",))), (("/r", "kept", None, None), ("/r/x", "root", 0, 1), ("/r/x/p", "inside", 0, 1), ("/r/y", "root", 1, 1), ("/r/y/p", "inside", 1, 1)))
    marked = t.withColumn("group_root", F.get("anc", F.lit(1))).withColumn("gid", F.when(F.col("group_root") < 5, 0).when(F.col("group_root") < 9, 1)).cache()
    ests, variances = [], []
    for a in combinations(range(1, 5), 2):
        for b in combinations(range(5, 9), 2):
            s = SampleTree(marked.where(F.col("group_root").isNull() | F.col("group_root").isin(*a, *b)), plan, 0)
            r = estimate.estimate(s, parse_twig("//p"), pooling="stratified").first()
            assert r["valid"] and r["bounded"]["lo"] <= r["est"] <= r["bounded"]["hi"]
            ests.append(r["est"])
            variances.append(r["var"])
    mean = sum(ests) / len(ests)
    assert mean == pytest.approx(18) and sum(variances) / 36 == pytest.approx(sum((e - mean) ** 2 for e in ests) / 36)
    r = estimate.estimate(s, parse_twig("//r[x][y]"), pooling="stratified").first()
    assert r["est"] == pytest.approx(16) and r["var"] is None and r["normal"]["lo"] is None and not r["valid"]
    r = estimate.estimate(s, parse_twig("//x/p"), restrict=True).first()
    assert (r["n"], r["m"]) == (4, 2)


def test_estimates_read_the_sample_only(wide):
    s = subtree_sample(wide, "0.1", 42)
    df = estimate.estimate(s, parse_twig("//order[line_R][line_N]"))
    assert df.inputFiles() and all("treesample-cut" in f for f in df.inputFiles())
    assert "InMemoryTableScan" not in df._jdf.queryExecution().executedPlan().toString()



def test_coverage_and_naive_baseline(wide):
    p = parse_twig("//order[line_R][line_N]")
    runs = measure.monte_carlo(wide, p, "0.1", range(60))
    c = measure.coverage(runs).first()
    assert c["chebyshev"] >= 0.95 and c["normal"] > 0.85 and abs(c["mean_est"] - c["true_size"]) < 4 * c["sd_est"] / 60**0.5
    first = estimate.estimate(subtree_sample(wide, "0.1", 5), p).first()
    assert runs.where("seed = 5").first()["est"] == pytest.approx(first["est"])


def test_monte_carlo_draws_in_spark(spark, wide, monkeypatch):
    """Each run is the draw of that seed, also where it is ranked in full; the driver gets no subtrees."""
    p = parse_twig("//order[line_R][line_N]")
    most, collect = [], type(wide).collect
    monkeypatch.setattr(type(wide), "collect", lambda df: most.append(r := collect(df)) or r)
    runs = {r["seed"]: r for r in measure.monte_carlo(wide, p, "0.05", range(3)).collect()}
    assert max(map(len, most)) < 100
    monkeypatch.undo()
    for seed in range(3):
        want = estimate.estimate(subtree_sample(wide, "0.05", seed), p).first()
        assert (runs[seed]["est"], runs[seed]["var"]) == pytest.approx((want["est"], want["var"]))
    plan, counts = measure.subtree_counts(wide, p, "0.05")
    pairs = [(1, g.gid) for g in plan.groups]
    assert measure._drawn_parts(counts, plan, pairs, full=True).agg(F.sum("c")).first()[0] == plan.n > measure._drawn_parts(counts, plan, pairs).agg(F.sum("c")).first()[0]


@pytest.mark.parametrize("name", ["capabilities", "example_auction", "example_unbiased", "uncertainty_support"])
def test_queries_read_a_given_table(spark, sf, name):
    from treesample import registry

    seen, read = [], spark.read.__class__.parquet
    try:
        spark.read.__class__.parquet = lambda self, *paths, **o: seen.extend(paths) or read(self, *paths, **o)
        registry.QUERIES[name](spark, sf).collect()
    finally:
        spark.read.__class__.parquet = read
    assert any(p.startswith(sf) for p in seen)


def test_markup_rules(spark):
    text = '<!-- <x> --><div a="1"><script>var t="</p>";</script><br><p>one<p>two</div></q><b/>'
    got = [(k, t, d) for k, t, d, _ in markup.parse(text) if k == "element"]
    assert got == [("element", "div", 0), ("element", "script", 1), ("element", "br", 1), ("element", "p", 1), ("element", "p", 2), ("element", "b", 0)]
    df = spark.createDataFrame([(1, text), (2, None)], "id long, body string")
    t = markup.tree_from_markup(df, "id", "body", kinds=("element", "attr", "text"))
    assert not any(validate(t).values()) and t.where("tag = '@a'").first()["value"] == "1"


def test_stream_equals_batch(spark, sf, tmp_path):
    from treesample.streaming import events as ev

    batch = relational.read(spark, sf, "events")
    batch.repartition(3).write.parquet(str(tmp_path / "in"))
    counts = ev.path_counts(ev.read_events(spark, str(tmp_path / "in"))).writeStream.outputMode("complete").format("memory").queryName("paths_now").trigger(availableNow=True).start()
    counts.awaitTermination()
    want = {r["label_path"]: r["n"] for r in ev.path_counts(batch).collect()}
    assert {r["label_path"]: r["n"] for r in spark.table("paths_now").collect()} == want
    keep = ev.IncrementalSample(spark, str(tmp_path / "all"), "0.2", 9)
    q = ev.read_events(spark, str(tmp_path / "in")).writeStream.foreachBatch(keep.absorb).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    a, b = keep.sample().nodes.select("node_id"), subtree_sample(relational.users_of(batch), "0.2", 9).nodes.select("node_id")
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def test_plan_has_no_cartesian_product(wide):
    df = match.match_regular(wide, parse_twig("//order[line_R][line_N]"))
    text = df._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in text and "NestedLoop" not in text
    assert plan_for(wide, "0.1").m == 186


def test_tree_source(spark, tmp_path):
    from treesample.sources import tree_source

    (tmp_path / "a.html").write_text("<div><p>one<p>two</div>")
    (tmp_path / "b.html").write_text("<div><br></div>")
    tree_source.register(spark)
    t = spark.read.format("tree").load(str(tmp_path)).where("kind = 'element'")
    got = sorted((r["doc_id"], r["label_path"]) for r in t.collect())
    assert got == [(0, "/document"), (0, "/document/div"), (0, "/document/div/p"), (0, "/document/div/p/p"), (1, "/document"), (1, "/document/div"), (1, "/document/div/br")]


def test_sql_surface(spark, wide):
    from treesample.sql import register

    c = register(spark)
    c.add("w", wide, subtree_sample(wide, "0.1", 42))
    assert one(c.twig_count("w", "//order[line_R][line_N]")) == 2783
    assert c.twig_estimate("w", "//order[line_R][line_N]").first()["est"] == pytest.approx(2570)
    assert c.twig_interval("w", "//order[line_R][line_N]").first()["hi"] == pytest.approx(3171.22, abs=0.01)
    assert spark.sql("select binom_ratio(4, 2, 2) as r").first()[0] == 6.0
    assert spark.sql("select count(*) from sample_w where tag = 'order'").first()[0] == 150


def _classes(nodes):
    """Classes of all nodes and their sizes, by recursion."""
    rows = {r["node_id"]: r for r in nodes.select("node_id", "parent_id", "tag").collect()}
    kids: dict = {}
    for r in rows.values():
        kids.setdefault(r["parent_id"], []).append(r["node_id"])

    def kind(i):
        return (rows[i]["tag"], tuple(sorted(Counter(kind(k) for k in kids.get(i, ())).items())))

    return Counter(kind(i) for i in rows)


def test_stable_summary_of_a_deep_tree_takes_few_jobs(spark, pages, wide):
    """No job for each level: whole subtrees are classed by one task, however deep; levels above them as before."""
    chain = [(i, i - 1 if i % 41 else None if i == 0 else 0, f"t{i % 3}") for i in range(160)]
    deep = small_tree(spark, chain).cache()
    jobs = spark.sparkContext
    jobs.setJobGroup("stable", "stable")
    stable = cluster.build_stable(deep)
    count = len(jobs.statusTracker().getJobIdsForGroup("stable"))
    jobs.setJobGroup("", "")
    assert sum(stable.count.values()) == 160 and count < 30
    for t, rooms in ((deep, (38, 1000)), (pages, (40, 10**6)), (wide, (20, 10**6))):
        t = t.cache()
        truth = _classes(t)
        for room in rooms:
            clusters, edges, root = cluster.stable_summary(t, room)
            found = clusters.collect()
            assert sorted(r["n"] for r in found) == sorted(truth.values()) and len({r["cls"] for r in found}) == len(truth)
            assert Counter(r["tag"] for r in found) == Counter(k[0] for k in truth)
            assert edges.count() == sum(len(k[1]) for k in truth) and edges.agg(F.sum("total")).first()[0] == t.count() - 1
            assert [r["n"] for r in found if r["cls"] == root] == [1]


def test_synopses_of_all_budgets_at_once(spark, pages, wide):
    """What is shared between the budgets changes none of them."""
    from treesample.model import rec_level

    for t in (pages.cache(), wide.cache()):
        for f, got in zip(("0.02", "0.3"), subtree_samples(t, ["0.02", "0.3"])):
            alone = subtree_sample(t, f)
            assert got.plan == alone.plan and got.nodes.columns == alone.nodes.columns
            keys = lambda s: sorted(tuple(str(r[c]) for c in ("node_id", "gid", "group_root")) for r in s.nodes.collect())
            assert keys(got) == keys(alone)
        summary, families = path_summary(t).collect(), kernel.family_counts(t).collect()
        graph, plain = kernel.kernel_of(summary, families), kernel.build_kernel(t)
        assert (graph.edges, graph.depth, graph.paths) == (plain.edges, plain.depth, plain.paths)
        assert t.where(F.col("rec_level") != rec_level(F.col("anc_tags"))).count() == 0
        truth = {r["label_path"]: r["n"] for r in summary}
        for b, got in zip((2000, 300), kernel.correct_each(graph, truth, [2000, 300])):
            assert got == kernel.correct(plain, path_summary(t), b)
    syn = cluster.build_stable(pages)
    squares = {c: sum(s * s for s, _ in k.values()) for c, k in syn.edges.items()}
    wrong = lambda n, k: sum(ss - s * s / n for s, ss in k.values())
    for a, b in [(a, b) for a in sorted(syn.tag)[:40] for b in sorted(syn.tag) if a < b and syn.tag[a] == syn.tag[b]]:
        both = {c: tuple(map(sum, zip(syn.edges[a].get(c, (0, 0)), syn.edges[b].get(c, (0, 0))))) for c in {*syn.edges[a], *syn.edges[b]}}
        rise = wrong(syn.count[a] + syn.count[b], both) - wrong(syn.count[a], syn.edges[a]) - wrong(syn.count[b], syn.edges[b])
        cost, freed = cluster._merge_cost(syn, squares, a, b)
        assert cost == pytest.approx(rise, abs=1e-6) and freed == 8 + 12 * (len(syn.edges[a]) + len(syn.edges[b]) - len(both))


def test_stable_summary_is_lossless_at_any_size(spark):
    """Above 100,000 clusters as well: 105,570 nodes with two different leaves each, one with three and one with four alike."""
    n = 460
    leaf = lambda host, i, tag: (F.lit(10**6).cast("long") * (F.lit(i) + 1) + host, F.concat(F.lit("t"), tag.cast("string")))
    pairs = spark.range(n).select(F.col("id").alias("i")).crossJoin(spark.range(n).select(F.col("id").alias("j"))).where("i < j").select((F.col("i") * n + F.col("j") + 1).alias("host"), "i", "j")
    hosts = pairs.select("host").unionByName(spark.createDataFrame([(500_000,), (500_001,)], "host long"))
    leaves = [pairs.select("host", leaf(F.col("host"), k, F.col(c))[0].alias("id"), leaf(F.col("host"), k, F.col(c))[1].alias("tag")) for k, c in enumerate("ij")]
    leaves.append(spark.createDataFrame([(h, h * 100 + k + 10**9, "t0") for h, many in ((500_000, 3), (500_001, 4)) for k in range(many)], "host long, id long, tag string"))
    zero, r, x = F.lit(0).cast("long"), F.lit("r"), F.lit("x")
    rows = spark.range(1).select(zero.alias("node_id"), r.alias("tag"), F.array(zero).alias("anc"), F.array(r).alias("anc_tags"))
    rows = rows.unionByName(hosts.select(F.col("host").alias("node_id"), x.alias("tag"), F.array(zero, "host").alias("anc"), F.array(r, x).alias("anc_tags")))
    for part in leaves:
        rows = rows.unionByName(part.select(F.col("id").alias("node_id"), "tag", F.array(zero, "host", "id").alias("anc"), F.array(r, x, F.col("tag")).alias("anc_tags")))
    stable = cluster.build_stable(nodes_of(rows))
    many = n * (n - 1) // 2 + 2
    assert len(stable.tag) == len(stable.count) == many + n + 1
    assert stable.size_bytes == 8 * (many + n + 1) + 12 * (2 * (many - 2) + 2 + many)
    counts = sorted(s for c, kids in stable.edges.items() if stable.tag[c] == "x" for s, ss in kids.values() if s > 1)
    assert counts == [3.0, 4.0] and stable.tag[stable.root] == "r"
    assert cluster.estimate_cluster(stable, parse_twig("/r/x[t3][t7]")) == 1


def test_merging_does_not_depend_on_how_pairs_are_kept(wide, pages, monkeypatch):
    """Pairs in runs, clusters in short arrays and parents taken together give the same synopses; nothing gets lost."""
    for t in (wide, pages):
        stable, budgets = cluster.build_stable(t), [3000, 1000, 300, 0]
        want = cluster.compress_each(stable, budgets)
        with monkeypatch.context() as m:
            m.setattr(cluster, "WAITING", 20), m.setattr(cluster, "FEW", 1)
            m.setattr(cluster._Queue, "PART", 3), m.setattr(cluster._Ordered, "LENGTH", 4)
            got = cluster.compress_each(stable, budgets)
        for x, y in zip(want, got):
            assert (x.tag, x.count, x.edges, x.root, x.size_bytes) == (y.tag, y.count, y.edges, y.root, y.size_bytes)
            assert sum(y.count.values()) == sum(stable.count.values()) == t.count()
            assert sum(s for kids in y.edges.values() for s, _ in kids.values()) == t.count() - 1
        # merging goes on from what it has given, by its names
        again = cluster.compress(cluster.ClusterSynopsis(dict(stable.tag), dict(stable.count), dict(stable.edges), stable.root), 1000)
        assert (again.tag, again.count, again.edges, again.root) == (want[1].tag, want[1].count, want[1].edges, want[1].root)
