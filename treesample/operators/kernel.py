"""Baseline: the kernel synopsis. A tag graph with counts for each recursion level, unfolded to label paths by
multiplying mean child counts, and a table of corrections for the paths and one-branch patterns it estimates worst. It
covers linear paths and existential twigs on both axes, not regular twigs."""

from __future__ import annotations


import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import REGULAR, Node, TwigPattern, UnsupportedPattern, path_regex

#: Modelled bytes of an edge entry and of a correction.
EDGE_BYTES, CORRECTION_BYTES = 16, 12


def kernel(nodes: DataFrame, recursion: bool = True) -> DataFrame:
    """(parent_tag, tag, rec_level, parents, children): for the child's recursion level, how many parents have such
    a child and how many children there are. The root's parent tag is ''."""
    level = F.col("rec_level") if recursion else F.lit(0)
    rows = nodes.select(F.coalesce(F.get("anc_tags", F.size("anc_tags") - 2), F.lit("")).alias("parent_tag"), "tag", level.alias("rec_level"), F.col("parent_id"))
    return rows.groupBy("parent_tag", "tag", "rec_level").agg(F.count_distinct("parent_id").alias("parents"), F.count("*").alias("children"))


@dataclass
class KernelSynopsis:
    edges: dict[tuple[str, str, int], tuple[int, int]]
    depth: int
    recursion: bool = True
    corrected: dict[str, int] = field(default_factory=dict)
    branches: dict[tuple[str, str, str], int] = field(default_factory=dict)  # (host path, branch tag, tag) -> true size
    paths: dict[str, tuple[float, float]] = field(default_factory=dict)  # label path -> (cardinality, existence share)

    @property
    def size_bytes(self) -> int:
        return EDGE_BYTES * len(self.edges) + CORRECTION_BYTES * (len(self.corrected) + len(self.branches))


def build_kernel(nodes: DataFrame, recursion: bool = True) -> KernelSynopsis:
    """Collects the tag graph: one row for each pair of tags and recursion level."""
    rows = kernel(nodes, recursion).collect()
    depth = nodes.agg(F.max("level")).first()[0]
    syn = KernelSynopsis({(r["parent_tag"], r["tag"], r["rec_level"]): (r["parents"], r["children"]) for r in rows}, depth, recursion)
    syn.paths = expand(syn)
    return syn


def family_counts(nodes: DataFrame) -> DataFrame:
    """(label_path, b, c, parents, size): for each path and pair of child tags, which may be the same, how many nodes
    of the path have both, and how many children c those have."""
    host = F.substring("label_path", F.lit(1), F.length("label_path") - F.length("tag") - 1)
    counts = nodes.where("parent_id is not null").groupBy("parent_id", host.alias("label_path"), "tag").agg(F.count("*").alias("n"))
    kids = counts.groupBy("parent_id", "label_path").agg(F.collect_list(F.struct("tag", "n")).alias("kids"))
    pairs = kids.select("label_path", "kids", F.explode("kids").alias("b")).select("label_path", F.col("b.tag").alias("b"), F.explode("kids").alias("k")).select("label_path", "b", F.col("k.tag").alias("c"), F.col("k.n").alias("n"))
    return pairs.groupBy("label_path", "b", "c").agg(F.count("*").alias("parents"), F.sum("n").alias("size"))


def kernel_of(summary: list, families: list) -> KernelSynopsis:
    """What ``build_kernel`` collects, from the rows of ``path_summary`` and of ``family_counts``."""
    at = {r["label_path"]: r for r in summary}
    edges = {("", r["tag"], r["rec_level"]): (0, r["n"]) for r in summary if r["level"] == 0}
    for r in families:
        if r["b"] == r["c"]:
            key = (at[r["label_path"]]["tag"], r["c"], at[f"{r['label_path']}/{r['c']}"]["rec_level"])
            parents, children = edges.get(key, (0, 0))
            edges[key] = (parents + r["parents"], children + r["size"])
    syn = KernelSynopsis(edges, max(r["level"] for r in summary))
    syn.paths = expand(syn)
    return syn


def expand(syn: KernelSynopsis, eps: float = 0.01) -> dict[str, tuple[float, float]]:
    """Label paths with estimated cardinalities; paths below eps or deeper than the tree are not followed, and a
    corrected path carries its correction on to the paths below it."""
    total: dict[tuple[str, int], int] = {}
    for (_, tag, rec), (_, n) in syn.edges.items():
        total[tag, rec] = total.get((tag, rec), 0) + n
    below: dict[str, list[str]] = {}
    for up, tag, _ in syn.edges:
        below.setdefault(up, [])
        if tag not in below[up]:
            below[up].append(tag)
    out: dict[str, tuple[float, float]] = {}
    todo: list[tuple[str, tuple[str, ...], float]] = []
    for tag in below.get("", []):
        card = float(syn.corrected.get("/" + tag, syn.edges["", tag, 0][1]))
        out["/" + tag] = (card, 1.0)
        todo.append(("/" + tag, (tag,), card))
    while todo:
        path, tags, card = todo.pop()
        if len(tags) > syn.depth:
            continue
        rec = max(tags.count(t) for t in tags) - 1 if syn.recursion else 0
        size = total.get((tags[-1], rec), 0)
        for tag in below.get(tags[-1], []):
            longer = (*tags, tag)
            level = max(longer.count(t) for t in set(longer)) - 1 if syn.recursion else 0
            entry = syn.edges.get((tags[-1], tag, level))
            if not entry or not size:
                continue
            to = f"{path}/{tag}"
            # parents of this recursion level only; a child may raise the level
            estimate = syn.corrected.get(to, card * entry[1] / size)
            if estimate < eps:
                continue
            out[to] = (float(estimate), min(1.0, entry[0] / size))
            todo.append((to, longer, float(estimate)))
    return out


def correct(syn: KernelSynopsis, summary: DataFrame, budget_bytes: int, min_gain: float = 0.0, branches: list[tuple] = ()) -> KernelSynopsis:
    """Stores the true sizes of the worst-estimated rooted paths, and of the worst patterns ``path[b]/c`` with one
    branch, until the budget is used or nothing is gained. branches: (path, b, c, true size) of all such patterns."""
    truth = {r["label_path"]: r["n"] for r in summary.groupBy("label_path").agg(F.sum("n").alias("n")).collect()}
    return correct_each(syn, truth, [budget_bytes], min_gain, branches)[0]


def correct_each(syn: KernelSynopsis, truth: dict[str, int], budgets: list[int], min_gain: float = 0.0, branches: list[tuple] = ()) -> list[KernelSynopsis]:
    """What ``correct`` gives for each budget: a budget only tells how many of the worst are stored. truth: true sizes
    of all label paths."""
    error = {p: abs(n - syn.paths.get(p, (0.0, 0.0))[0]) for p, n in truth.items()}
    error |= {p: e for p, (e, _) in syn.paths.items() if p not in truth}
    size = {(p, b, c): n for p, b, c, n in branches}
    for p, b, c in size:
        here, (card, exists) = syn.paths.get(p, (0.0, 0.0))[0], syn.paths.get(f"{p}/{b}", (0.0, 0.0))
        share = min(1.0, card / here, exists) if here else 0.0  # of the nodes of p with a child b
        error[p, b, c] = abs(size[p, b, c] - syn.paths.get(f"{p}/{c}", (0.0, 0.0))[0] * share)
    ranked = sorted((p for p in error if error[p] > min_gain), key=lambda p: (-error[p], str(p)))
    done = []
    for budget in budgets:
        worst = ranked[: max(0, (budget - EDGE_BYTES * len(syn.edges)) // CORRECTION_BYTES)]
        pairs = {p: size[p] for p in worst if isinstance(p, tuple)}
        worst = [p for p in worst if isinstance(p, str)]
        out = KernelSynopsis(syn.edges, syn.depth, syn.recursion, {p: truth.get(p, 0) for p in worst}, pairs)
        out.paths = {p: v for p, v in expand(out).items() if v[0] > 0}
        for p in worst:  # paths that the graph would not reach
            if truth.get(p):
                out.paths[p] = (float(truth[p]), out.paths.get(p, (0.0, 1.0))[1])
        done.append(out)
    return done


def corrections(nodes_summary: DataFrame, syn: KernelSynopsis) -> DataFrame:
    """(label_path, n, estimate, error), worst first: the candidates that ``correct`` chooses from."""
    spark = nodes_summary.sparkSession
    est = spark.createDataFrame([(p, float(c)) for p, (c, _) in syn.paths.items()], "label_path string, estimate double")
    truth = nodes_summary.groupBy("label_path").agg(F.sum("n").alias("n"))
    joined = truth.join(F.broadcast(est), "label_path", "left").withColumn("estimate", F.coalesce("estimate", F.lit(0.0)))
    return joined.withColumn("error", F.abs(F.col("n") - F.col("estimate"))).orderBy(F.desc("error"), "label_path")


def _witness(syn: KernelSynopsis, pattern: TwigPattern, path: str, branch: Node) -> float:
    """Probability that a node of a path has a witness for a branch."""
    rest, last = [], branch
    while True:
        rest.append(last)
        kids = pattern.children(last.qid)
        if len(kids) != 1:
            break
        last = kids[0]
    hit = re.compile(path_regex(rest)[1:-1] + "$")
    here = syn.paths[path][0]
    miss = 1.0
    for p in syn.paths:
        if p.startswith(path + "/") and hit.fullmatch(p[len(path) :]):
            card, exists = syn.paths[p]
            share = min(1.0, card / here) if here else 0.0
            share = min(share, exists) if p.count("/") == path.count("/") + 1 else share
            for kid in pattern.children(last.qid):
                share *= _witness(syn, pattern, p, kid)
            miss *= 1 - share
    return 1 - miss


def estimate_kernel(syn: KernelSynopsis, pattern: TwigPattern) -> float:
    if pattern.kind == REGULAR:
        raise UnsupportedPattern("the kernel synopsis does not cover regular twigs")
    steps = pattern.trunk
    whole = re.compile(path_regex(steps))
    off = [n for n in pattern.nodes if not n.trunk]
    plain = len(off) == 1 and len(steps) > 1 and off[0].parent == steps[-2].qid and off[0].axis == steps[-1].axis == "/" and not off[0].tests and not steps[-1].tests
    total = 0.0
    known = set()
    if plain:  # stored sizes, also of paths that the graph would not reach
        part = re.compile(path_regex(steps[:-1]))
        for (host, b, c), n in syn.branches.items():
            if b == off[0].tag and c == steps[-1].tag and part.fullmatch(host):
                total += n
                known.add(f"{host}/{c}")
    for path, (card, _) in syn.paths.items():
        if path in known or not whole.fullmatch(path):
            continue
        share = 1.0
        for k, step in enumerate(steps):
            branches = [c for c in pattern.children(step.qid) if not c.trunk]
            if branches:
                part = re.compile(path_regex(steps[: k + 1]))
                cut = path.split("/")
                heads = ["/".join(cut[:i]) for i in range(2, len(cut) + 1)]
                hosts = [h for h in heads if part.fullmatch(h) and h in syn.paths]
                for b in branches:
                    share *= max((_witness(syn, pattern, h, b) for h in hosts), default=0.0)
        total += card * share
    return total
