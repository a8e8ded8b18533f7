"""Domains, merge pairs and task lists. Tile rows, tile columns, panels and domains count from 0.

``mt`` x ``nt`` tiles lie in ``p`` domains of ``loc = ceil(mt / p)`` tile rows. In panel ``k`` a domain's head row is
its first row at or below the diagonal. Variants differ in what happens inside a domain only:

* ``tile``: one domain whatever ``p`` is; * ``domain``: rows fold into the head one after the other;
* ``full``: every row is factored alone and rows merge in a binary tree; * ``tree_sync``: as ``domain``, with a
  barrier between merging and the updates of the trailing columns.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from math import ceil

VARIANTS = ("tile", "domain", "full", "tree_sync")
#: Leading flops of each kernel in units of nb**3 / 3.
WEIGHTS = {"F": 4, "S": 6, "M": 2, "FU": 6, "SU": 12, "MU": 6}


@dataclass(frozen=True)
class Layout:
    mt: int
    nt: int
    p: int = 1
    variant: str = "domain"

    def __post_init__(self):
        if self.variant not in VARIANTS:
            raise ValueError(f"variant {self.variant!r} is none of {VARIANTS}")
        if not 1 <= self.p <= self.mt:
            raise ValueError(f"{self.p} domains need as many tile rows; there are {self.mt}")
        if self.variant == "tile":
            object.__setattr__(self, "p", 1)

    @property
    def loc(self) -> int:
        return ceil(self.mt / self.p)

    @property
    def panels(self) -> int:
        return min(self.mt, self.nt)

    def domain_of(self, row: int) -> int:
        return row // self.loc

    def rows(self, d: int, k: int) -> range:
        """Tile rows of a domain that panel ``k`` still has."""
        return range(max(k, d * self.loc), min((d + 1) * self.loc, self.mt))

    def active(self, k: int) -> list[int]:
        return list(range(k // self.loc, ceil(self.mt / self.loc)))

    def heads(self, k: int) -> list[int]:
        return [self.rows(d, k)[0] for d in self.active(k)]


def tree_pairs(members: list[int], arity: int = 2) -> list[list[tuple[int, int]]]:
    """Stages of (kept, merged) members; with ``arity`` 2 the binary tree, with more a flatter one."""
    out = []
    while len(members) > 1:
        groups = [members[i : i + arity] for i in range(0, len(members), arity)]
        out.append([(g[0], x) for g in groups for x in g[1:]])
        members = [g[0] for g in groups]
    return out


def merge_stages(d: int, arity: int = 2) -> int:
    n = 0
    while d > 1:
        d, n = ceil(d / arity), n + 1
    return n


@dataclass(frozen=True)
class Task:
    task_id: int
    kind: str
    k: int
    j: int  # tile column it writes; k itself for panel kernels
    i1: int
    i2: int  # -1 for kernels on one row
    stage: int

    @property
    def weight(self) -> int:
        return WEIGHTS[self.kind]


def steps(layout: Layout, k: int):
    """``(kind, i1, i2, stage)`` of the panel kernels of one panel in the order in which they are issued."""
    for d in layout.active(k):
        rows = layout.rows(d, k)
        if layout.variant == "full":
            yield from (("F", i, -1, 0) for i in rows)
            for s, stage in enumerate(tree_pairs(list(rows)), 1):
                yield from (("M", a, b, s) for a, b in stage)
        else:
            yield "F", rows[0], -1, 0
            yield from (("S", rows[0], i, 0) for i in rows[1:])
    local = merge_stages(layout.loc) if layout.variant == "full" else 0
    for s, stage in enumerate(tree_pairs(layout.heads(k)), 1):
        yield from (("M", a, b, local + s) for a, b in stage)


def tasks(layout: Layout) -> list[Task]:
    out: list[Task] = []

    def add(*x):
        out.append(Task(len(out), *x))

    for k in range(layout.panels):
        todo = list(steps(layout, k))
        if layout.variant == "tree_sync":
            for kind, a, b, s in todo:
                add(kind, k, k, a, b, s)
            for kind, a, b, s in todo:
                for j in range(k + 1, layout.nt):
                    add(kind + "U", k, j, a, b, s)
        else:
            for kind, a, b, s in todo:
                add(kind, k, k, a, b, s)
                for j in range(k + 1, layout.nt):
                    add(kind + "U", k, j, a, b, s)
    return out


def task_counts(layout: Layout) -> dict[str, int]:
    """In closed form, without listing tasks."""
    out = Counter()
    for k in range(layout.panels):
        r, d, u = layout.mt - k, len(layout.active(k)), layout.nt - 1 - k
        panel = {"F": r, "S": 0, "M": r - 1} if layout.variant == "full" else {"F": d, "S": r - d, "M": d - 1}
        for kind, n in panel.items():
            out[kind] += n
            out[kind + "U"] += n * u
    return dict(out)


def accesses(task: Task) -> list[tuple[tuple[int, int], str, str]]:
    """``(tile, half, mode)``: which half of which tile a task reads or writes. Reflectors of a first factorization lie
    below the diagonal (half L), the factor and the reflectors of merges on and above it (U)."""
    t, k = task, task.k
    if t.kind == "F":
        return [((t.i1, k), "U", "w"), ((t.i1, k), "L", "w")]
    if t.kind == "S":
        return [((t.i1, k), "U", "w"), ((t.i2, k), "U", "w"), ((t.i2, k), "L", "w")]
    if t.kind == "M":
        return [((t.i1, k), "U", "w"), ((t.i2, k), "U", "w")]
    if t.kind == "FU":
        return [((t.i1, k), "L", "r"), ((t.i1, t.j), "U", "w"), ((t.i1, t.j), "L", "w")]
    source = [((t.i2, k), "U", "r")] + [((t.i2, k), "L", "r")] * (t.kind == "SU")
    return source + [((i, t.j), h, "w") for i in (t.i1, t.i2) for h in "UL"]
