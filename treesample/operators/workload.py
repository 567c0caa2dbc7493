"""Workloads: random linear paths and twigs drawn from the data tree, with their exact sizes.

Set 1 has child steps only; set 2 has at least one descendant step. The simple group holds linear paths of 2 to 5
steps and existential twigs, the complex group regular twigs of two or three branches; branches have one or two steps.
All queries are positive. Sizes come from shared aggregates, not from a job for each query: linear paths from the path
summary, twigs from one count of children (or descendants) by node and branch, joined with the candidates."""

from __future__ import annotations

import random
import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import path_summary
from ..plans.pattern import DESCENDANT, EXISTENTIAL, LINEAR, REGULAR, TwigPattern, canonical, parse_twig, path_regex
from .kernel import family_counts
from .sample import draw_key

#: Sizes of the published query sets by kind of tree, group and set, to be asked for by ``gen_workload``.
SET_SIZES = {
    "flat": {("simple", 1): 854, ("simple", 2): 814, ("complex", 1): 776, ("complex", 2): 698},
    "light": {("simple", 1): 927, ("simple", 2): 959, ("complex", 1): 818, ("complex", 2): 857},
    "deep": {("simple", 1): 2167, ("simple", 2): 1717, ("complex", 1): 1721, ("complex", 2): 1468},
}


@dataclass(frozen=True)
class Query:
    qid: int
    set_no: int
    group: str
    pattern: TwigPattern
    true_size: int


def branch_table(nodes: DataFrame) -> list[tuple]:
    """(label_path, b, c, size): the true size of ``label_path[b]/c`` for each path and pair of child tags."""
    return [tuple(r) for r in family_counts(nodes).where("b <> c").select("label_path", "b", "c", "size").orderBy("label_path", "b", "c").collect()]


class Source:
    """What the workloads of one tree share: its path summary and the root paths of some drawn nodes."""

    def __init__(self, nodes: DataFrame, seed: int = 42, draws: int = 4000):
        self.nodes, self.seed = nodes, seed
        self.summary = [(r["label_path"], r["n"]) for r in path_summary(nodes).groupBy("label_path").agg(F.sum("n").alias("n")).orderBy("label_path").collect()]
        self.drawn = [r["anc_tags"] for r in nodes.orderBy(draw_key(seed, F.col("node_id")), "node_id").limit(draws).select("anc_tags").collect()]
        self._labels: dict[tuple[str, str], list[str]] = {}

    def labels(self, path: str, axis: str) -> list[str]:
        """Branches of one or two steps below the nodes of a path: ``./a``, ``./a/b``, ``.//a``, ``.//a/b``."""
        if (path, axis) not in self._labels:
            found = set()
            for p, _ in self.summary:
                if p.startswith(path + "/"):
                    rest = p[len(path) + 1 :].split("/")
                    for k in (1, 2):
                        if len(rest) == k or axis == DESCENDANT and len(rest) > k:
                            found.add("." + axis + "/".join(rest[-k:]))
            self._labels[path, axis] = sorted(found)
        return self._labels[path, axis]

    def sizes(self, candidates: list[tuple[str, list[str]]]) -> list[dict[str, tuple[int, int]]]:
        """For (host tag, branches): by host path, the sums over hosts with all branches of the product of their
        counts, and of the last branch's count."""
        out: list[dict[str, tuple[int, int]]] = [{} for _ in candidates]
        asked = {(tag, tuple(branches)) for tag, branches in candidates}
        if not asked:
            return out
        # which ancestor a node of each label path counts for, and as an end of which branch: known from the summary
        number = {b: i for i, b in enumerate(sorted({b for _, branches in asked for b in branches}))}
        by_tag: dict[str, set[str]] = {}
        for tag, branches in asked:
            by_tag.setdefault(tag, set()).update(branches)
        paths = [q for q, _ in self.summary]
        hosts = [h for h in paths if h.rpartition("/")[2] in by_tag]
        targets = []
        for i, h in enumerate(hosts):
            for b in by_tag[h.rpartition("/")[2]]:
                axis = DESCENDANT if b.startswith("." + DESCENDANT) else "/"
                want = b[1 + len(axis) :].split("/")
                for q in paths:
                    rest = q[len(h) + 1 :].split("/")
                    if q.startswith(h + "/") and rest[-len(want) :] == want and (axis == DESCENDANT or len(rest) == len(want)):
                        targets.append((q, h.count("/") - 1, i, number[b]))
        if not targets:
            return out
        table = self.nodes.sparkSession.createDataFrame(targets, "label_path string, depth int, host int, branch int")
        ends = self.nodes.select("label_path", "anc").join(F.broadcast(table), "label_path")
        counts = ends.groupBy(F.get("anc", F.col("depth")).alias("node_id"), "host", "branch").agg(F.count("*").alias("c"))
        each = counts.groupBy("node_id", "host").agg(F.collect_list("branch").alias("branch"), F.collect_list("c").alias("c")).select("host", "branch", "c")
        listed = sorted(asked)
        todo = [[(k, [number[b] for b in branches]) for k, (tag, branches) in enumerate(listed) if tag == h.rpartition("/")[2]] for h in hosts]
        parts = each.mapInArrow(_products(todo), "cid int, host int, times double, last double").groupBy("cid", "host").agg(F.sum("times").alias("times"), F.sum("last").alias("last"))
        found: dict[tuple, dict[str, tuple[int, int]]] = {}
        for r in parts.where("times > 0").collect():
            found.setdefault(listed[r["cid"]], {})[hosts[r["host"]]] = (int(r["times"]), int(r["last"]))
        return [found.get((tag, tuple(branches)), {}) for tag, branches in candidates]


def _products(todo: list[list[tuple[int, list[int]]]]):
    """An Arrow function over (host path, branches, counts) of one host a row: for each candidate (number, branches) of
    a host path the sums of the products of its counts, and of the last one's where all are there."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            host, branch, c = (batch.column(i) for i in range(3))
            hosts, sizes = host.to_numpy(), branch.value_lengths().to_numpy()
            row, at, n = np.repeat(np.arange(len(hosts)), sizes), branch.flatten().to_numpy(), c.flatten().to_numpy()
            out: list[tuple] = []
            for h in np.unique(hosts).tolist():
                mine = np.flatnonzero(hosts == h)
                place = np.full(len(hosts), -1)
                place[mine] = np.arange(len(mine))
                used = hosts[row] == h
                columns: dict[int, object] = {}
                for b in {b for _, branches in todo[h] for b in branches}:
                    pick = used & (at == b)
                    columns[b] = np.zeros(len(mine))
                    columns[b][place[row[pick]]] = n[pick]
                for k, branches in todo[h]:
                    times = np.prod([columns[b] for b in branches], axis=0)
                    if times.any():
                        out.append((k, h, float(times.sum()), float(columns[branches[-1]][times > 0].sum())))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate((pa.int32(), pa.int32(), pa.float64(), pa.float64()))], names=["cid", "host", "times", "last"])

    return run


def gen_workload(source: Source | DataFrame, group: str, set_no: int, k: int = 100, seed: int = 42) -> list[Query]:
    """Up to k different positive queries, the same for equal trees and seeds; fewer if the drawn nodes give no more."""
    return gen_workloads(source, {(group, set_no): k}, seed)


def gen_workloads(source: Source | DataFrame, sets: dict[tuple[str, int], int], seed: int = 42) -> list[Query]:
    """The queries of several (group, set) of given sizes, one set after the other; the tree is read once for all."""
    source = source if isinstance(source, Source) else Source(source, seed)
    listed = [(g, n, k, c) for (g, n), k in sets.items() for c in _candidates(source, g, n, k, seed)]
    counted = iter(source.sizes([(c[3], c[4]) for *_, c in listed if c[1] is None]))
    out: list[Query] = []
    taken: dict[tuple[str, int], int] = {}
    for group, set_no, k, (p, size, text, _, _) in listed:
        if size is None:
            by = next(counted)
            hit = re.compile(path_regex(list(parse_twig(text, LINEAR).nodes)))
            rows = {q: v for q, v in by.items() if hit.match(q)}
            if p.kind == EXISTENTIAL and p.nodes[p.output].axis == DESCENDANT and any(q != r and q.startswith(r + "/") for r in rows for q in rows):
                continue  # descendants below several hosts would need a distinct count
            size = sum(v[1] if p.kind == EXISTENTIAL else v[0] for v in rows.values())
        qid = taken.get((group, set_no), 0)
        if size > 0 and qid < k and (p.axes == "descendant") == (set_no == 2):
            out.append(Query(qid, set_no, group, p, int(size)))
            taken[group, set_no] = qid + 1
    return out


def _candidates(source: Source, group: str, set_no: int, k: int, seed: int) -> list[tuple]:
    """(pattern, size or None, trunk text, host tag, branches): three times as many as are asked for, if there are."""
    rng = random.Random(seed * 10 + set_no)
    candidates: dict[str, tuple] = {}  # canonical text -> (pattern, size or None, trunk text, host tag, branches)

    def loosen(steps: list[tuple[str, str]]) -> list[tuple[str, str]]:
        drop = rng.randint(0, min(2, max(0, len(steps) - 2)))
        for _ in range(drop):
            del steps[rng.randrange(1, len(steps) - 1)]
        at = rng.randrange(1, len(steps))
        return [(("//" if i == at or (i and rng.random() < 0.3) else a), t) for i, (a, t) in enumerate(steps)]

    def trunk(tags: list[str], most: int) -> str:
        take = tags[-rng.randint(1, min(most, len(tags))) :]
        return "//" + "/".join(take)

    def path(tags: list[str]) -> None:
        if len(tags) < 2:
            return
        take = tags[-rng.randint(2, min(5, len(tags))) :]
        steps = [("//", take[0])] + [("/", t) for t in take[1:]]
        text = "".join(a + t for a, t in (loosen(steps) if set_no == 2 else steps))
        p = parse_twig(text, LINEAR)
        hit = re.compile(path_regex(list(p.nodes)))
        candidates.setdefault(f"{LINEAR} {canonical(p)}", (p, sum(n for q, n in source.summary if hit.match(q)), None, None, None))

    def twig(tags: list[str]) -> None:
        # any node above a drawn one may carry the branches; at the root, a witness nearly always lies in another
        # subtree than the output, which no method can tell from none
        least = min(2 if group == "simple" else 1, len(tags))
        host = tags[: rng.randint(least, len(tags))]
        own = "/" + "/".join(host)
        near = source.labels(own, "/")
        far = source.labels(own, DESCENDANT) if set_no == 2 else []
        n = 2 if group == "simple" else rng.randint(2, 3)
        if len(near if set_no == 1 else far) < n:
            return
        branches = rng.sample(near, n) if set_no == 1 else rng.sample(far, n)
        if set_no == 2 and near and rng.random() < 0.3:  # one child step beside descendant steps
            branches[0] = rng.choice(near)
        text = trunk(host, 3)
        if group == "simple":
            last = branches[-1]
            if last.count("/") > (2 if last.startswith(".//") else 1):  # the output is a single step
                return
            p = parse_twig(f"{text}[{branches[0]}]{last[1:]}", EXISTENTIAL)
        else:
            p = parse_twig(text + "".join(f"[{b}]" for b in branches), REGULAR)
        candidates.setdefault(f"{p.kind} {canonical(p)}", (p, None, text, host[-1], branches))

    for i, tags in enumerate(source.drawn):
        if len(candidates) >= 3 * k:
            break
        (path if group == "simple" and i % 2 == 0 else twig)(tags)
    return list(candidates.values())
