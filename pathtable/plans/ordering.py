"""When results of a chain of containment joins need sorting or duplicate removal.

A down-hop from contexts that cannot nest, streamed in key order, gives each result once and in key order. From contexts
that can nest, an inner join repeats results. Duplicates are then removed at the hop that leaves recursion (exit), at every
hop (every_hop), at the end only (late), or never made (semi).
"""

from __future__ import annotations

from dataclasses import dataclass

MODES = ("semi", "exit", "every_hop", "late")


@dataclass(frozen=True)
class Props:
    ordered: bool
    distinct: bool
    nest_free: bool


@dataclass(frozen=True)
class Stage:
    first: int
    last: int
    distinct: bool
    sort: bool


def after_down(p: Props, result_nest_free: bool, semi: bool) -> Props:
    once = p.nest_free or semi
    return Props(p.ordered and once, p.distinct and once, result_nest_free)


def stage_plan(recursive: list[bool], mode: str = "exit") -> list[Stage]:
    """Stages over the fragments of a backbone; recursive[i]: can results of fragment i nest?"""
    n = len(recursive)
    if mode == "semi":
        return [Stage(0, n - 1, False, False)]
    if mode == "late":
        return [Stage(0, n - 1, True, True)]
    if mode == "every_hop":
        return [Stage(i, i, i > 0 and recursive[i - 1], False) for i in range(n)]
    out, first, open_ = [], 0, False  # open_: contexts so far may hold duplicates
    for i in range(1, n):
        if recursive[i - 1]:
            open_ = True
            if not recursive[i]:  # recursion is left: remove duplicates here and close the stage
                out.append(Stage(first, i, True, True))
                first, open_ = i + 1, False
            elif i == n - 1:
                out.append(Stage(first, i, True, True))
                first, open_ = i + 1, False
    if first < n:
        out.append(Stage(first, n - 1, open_, open_))
    return out
