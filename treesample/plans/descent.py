"""The descent: which groups of subtrees are sampled, and which nodes above them are kept.

Whether a node lies in a sampled group depends on its label path alone, so the descent runs over the path
summary (one row for each distinct path) instead of the data.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterable
from dataclasses import dataclass
from decimal import Decimal

KEPT, ROOT, INSIDE = "kept", "root", "inside"


@dataclass(frozen=True)
class Group:
    gid: int
    key: str
    level: int
    n: int
    m: int
    paths: tuple[str, ...]


@dataclass(frozen=True)
class Plan:
    fraction: Decimal
    groups: tuple[Group, ...]
    decisions: tuple[tuple[str, str, int | None, int | None], ...]  # label path, decision, gid, level of the root

    @property
    def n(self) -> int:
        return sum(g.n for g in self.groups)

    @property
    def m(self) -> int:
        return sum(g.m for g in self.groups)


def sample_size(n: int, f: Decimal, rounding: str) -> int:
    x = n * f
    m = {"floor": math.floor, "ceil": math.ceil, "round": lambda v: math.floor(v + Decimal("0.5"))}[rounding](x)
    return min(n, max(1, int(m)))


def plan_descent(summary: Iterable[tuple[str, int, str, int]], f: float | str | Decimal, threshold: str = "ge", group_by: str = "level_tag", rounding: str = "floor") -> Plan:
    """summary: (label_path, level, tag, count). A group of n roots is sampled if n * f >= 1 ('ge') or > 1
    ('gt'); otherwise its nodes are kept and their children are looked at. group_by: 'level_tag', 'label_path', or
    'tag' (one decision for each tag, counted over the whole tree)."""
    f = Decimal(str(f))
    rows = {p: (level, tag, n) for p, level, tag, n in summary}
    below: dict[str, list[str]] = defaultdict(list)
    for p in rows:
        below[p.rpartition("/")[0]].append(p)
    by_tag: dict[str, int] = defaultdict(int)
    for _, tag, n in rows.values():
        by_tag[tag] += n
    enough = lambda n: n * f >= 1 if threshold == "ge" else n * f > 1
    groups: list[Group] = []
    decided: dict[str, tuple[str, int | None, int | None]] = {}
    whole: dict[str, int] = {}  # for group_by='tag': gid by tag, -1 for kept

    def inside(path: str, gid: int, level: int) -> None:
        todo = list(below[path])
        while todo:
            p = todo.pop()
            decided[p] = (INSIDE, gid, level)
            todo += below[p]

    frontier = sorted(below[""])
    while frontier:
        keyed: dict[str, list[str]] = defaultdict(list)
        for p in frontier:
            keyed[p if group_by == "label_path" else rows[p][1]].append(p)
        frontier = []
        for key, paths in sorted(keyed.items()):
            level, tag, _ = rows[paths[0]]
            n = sum(rows[p][2] for p in paths)
            if group_by == "tag":
                gid = whole.get(tag)
                if gid is None:
                    whole[tag] = gid = len(groups) if enough(by_tag[tag]) else -1
                    if gid >= 0:
                        groups.append(Group(gid, tag, level, 0, 0, ()))
                if gid >= 0:
                    g = groups[gid]
                    groups[gid] = Group(gid, tag, min(level, g.level), g.n + n, sample_size(g.n + n, f, rounding), (*g.paths, *paths))
                    chosen = gid
                else:
                    chosen = None
            elif enough(n):
                chosen = len(groups)
                groups.append(Group(chosen, key, level, n, sample_size(n, f, rounding), tuple(paths)))
            else:
                chosen = None
            for p in paths:
                if chosen is None:
                    decided[p] = (KEPT, None, None)
                    frontier += below[p]
                else:
                    decided[p] = (ROOT, chosen, level)
                    inside(p, chosen, level)
        frontier.sort()
    return Plan(f, tuple(groups), tuple((p, *decided[p]) for p in sorted(decided)))
