import re

import pytest

from treesample.plans.descent import plan_descent
from treesample.plans.pattern import EXISTENTIAL, LINEAR, REGULAR, canonical, embeddings_on_path, parse_twig, path_regex


def test_kinds_axes_and_spans():
    p = parse_twig("/a//b[./c][.//d]/e", EXISTENTIAL)
    assert [n.tag for n in p.nodes] == ["a", "b", "c", "d", "e"] and [n.tag for n in p.trunk] == ["a", "b", "e"]
    assert p.axes == "descendant" and p.max_span == 3 and p.nodes[p.output].tag == "e"
    assert parse_twig("//a/b").kind == LINEAR and parse_twig("//a[b][c]").kind == REGULAR
    assert parse_twig("//a[b]/c").axes == "child"


def test_value_tests_and_errors():
    p = parse_twig("//a[.>5]/b[.='x y']")
    assert p.nodes[0].tests == ((">", 5.0),) and p.nodes[1].tests == (("=", "x y"),)
    for bad in ("", "a/b", "//a[", "//a[b", "//a]"):
        with pytest.raises(ValueError):
            parse_twig(bad)
    with pytest.raises(ValueError):
        parse_twig("//a[b]", LINEAR)


def test_branch_order_does_not_matter():
    assert canonical(parse_twig("//a[b][.//c]")) == canonical(parse_twig("//a[.//c][b]"))


@pytest.mark.parametrize(("pattern", "path", "nodes", "ways"), [("//p//p", "/s/p/b/p", True, 1), ("//p//p", "/p/p/p", True, 2), ("/s/p", "/s/p", True, 1), ("/p", "/s/p", False, 0), ("//b/br", "/s/b/p/br", False, 0), ("//*/p", "/s/p", True, 1)])
def test_paths(pattern, path, nodes, ways):
    steps = list(parse_twig(pattern).nodes)
    assert bool(re.match(path_regex(steps), path)) == nodes
    assert embeddings_on_path(path[1:].split("/"), steps) == ways


BOOKS = [("/r", 0, "r", 1), ("/r/book", 1, "book", 10_000), ("/r/article", 1, "article", 20_000)]
SITES = [("/r", 0, "r", 1), ("/r/open", 1, "open", 100), ("/r/closed", 1, "closed", 200), ("/r/open/x", 2, "x", 30_000), ("/r/closed/y", 2, "y", 30_000)]


def test_descent_of_the_worked_examples():
    plan = plan_descent(BOOKS, "0.01")
    assert {g.key: g.m for g in plan.groups} == {"book": 100, "article": 200} and (plan.n, plan.m) == (30_000, 300)
    plan = plan_descent(SITES, "0.004")
    assert {g.key: (g.level, g.m) for g in plan.groups} == {"x": (2, 120), "y": (2, 120)}
    assert {p for p, d, _, _ in plan.decisions if d == "kept"} == {"/r", "/r/open", "/r/closed"}


def test_threshold_variants_differ_at_one():
    rows = [("/r", 0, "r", 1), ("/r/a", 1, "a", 100), ("/r/a/b", 2, "b", 500)]
    assert [g.key for g in plan_descent(rows, "0.01").groups] == ["a"]
    assert [g.key for g in plan_descent(rows, "0.01", threshold="gt").groups] == ["b"]
    assert plan_descent(rows, "0.013", rounding="ceil").groups[0].m == 2


def test_whole_tree_at_fraction_one():
    assert [(g.key, g.n, g.m) for g in plan_descent(BOOKS, 1).groups] == [("r", 1, 1)]
    plan = plan_descent(BOOKS, 1, threshold="gt")
    assert all(g.n == g.m for g in plan.groups) and len(plan.groups) == 2


def test_grouping_variants():
    rows = [("/r", 0, "r", 1), ("/r/a", 1, "a", 60), ("/r/b", 1, "b", 60), ("/r/a/c", 2, "c", 90), ("/r/b/c", 2, "c", 90)]
    assert {g.key: g.n for g in plan_descent(rows, "0.01").groups} == {"c": 180}
    assert not plan_descent(rows, "0.01", group_by="label_path").groups
    assert {g.key: g.n for g in plan_descent(rows, "0.01", group_by="tag").groups} == {"c": 180}
