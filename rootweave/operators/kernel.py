"""Union-find inside one task: spanning forests of whatever edges the task holds.

`contract` works on whole arrays at a time, with the same choice of start value,
shortening and final pass; `Scalar` takes one edge after the other and counts every
parent it reads and writes. Both are pure functions of
their input, so a task that runs again gives the same rows.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

STARTS = ("own_id", "smallest", "first_smaller")
JUMPS = ("full", "single", "none", "skip", "alternate")
FINALS = ("skip", "full", "single")


def dense(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids that occur, ascending, and the place of each end among them; by a bitmap where the ids lie close."""
    if not len(lo):
        return lo, lo, hi
    low = int(min(lo.min(), hi.min()))
    span = int(max(lo.max(), hi.max())) - low + 1
    if span <= 8 * len(lo) + 1024:
        seen = np.zeros(span, bool)
        seen[lo - low] = seen[hi - low] = True
        place = np.cumsum(seen) - 1
        return np.flatnonzero(seen) + low, place[lo - low], place[hi - low]
    ids, at = np.unique(np.concatenate([lo, hi]), return_inverse=True)
    return ids, at[: len(lo)], at[len(lo) :]


def climb(p: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Roots of v; the parents stay as they are."""
    while not np.array_equal(up := p[v], v):
        v = up
    return v


def contract(lo: np.ndarray, hi: np.ndarray, start: str = "first_smaller", jump: str = "skip", final: str = "single") -> tuple[np.ndarray, np.ndarray]:
    """Ids that occur, ascending, and the smallest id of the set each is in; lo < hi.

    All edges at a time: each round the ends of the live edges move up and the paths
    get shorter as `jump` says, edges inside one tree leave, and the larger ends that
    are roots point to the smallest end that meets them. An edge whose larger end
    isn't a root, or lost, goes on from there.
    """
    ids, a, b = dense(lo, hi)
    p = np.arange(len(ids))
    if start == "smallest":
        np.minimum.at(p, b, a)
    elif start == "first_smaller":
        p[b[::-1]] = a[::-1]
    while len(a):
        if jump == "skip":
            a, b = p[a], p[b]
            p = p[p]
        elif jump == "full":
            while not np.array_equal(q := p[p], p):
                p = q
            a, b = p[a], p[b]
        else:
            x, y = climb(p, a), climb(p, b)
            if jump == "single":
                p[a], p[b] = x, y
            a, b = x, y
        live = a != b
        a, b = np.minimum(a[live], b[live]), np.maximum(a[live], b[live])
        root = p[b] == b
        np.minimum.at(p, b[root], a[root])
    if final == "single":
        todo = np.flatnonzero(p[p] != p)
        while len(todo):
            p[todo] = p[p[todo]]
            todo = todo[p[p[todo]] != p[todo]]
    else:
        while not np.array_equal(q := p[p], p):
            p = q
    return ids, ids[p]


class Scalar:
    """One edge after the other, with a choice of start value, shortening and final pass."""

    def __init__(self, start: str = "first_smaller", jump: str = "skip", final: str = "single"):
        if start not in STARTS or jump not in JUMPS or final not in FINALS:
            raise ValueError(f"no such variant: {start}, {jump}, {final}")
        self.start, self.jump, self.final = start, jump, final
        self.p: list[int] = []
        self.reads = self.writes = self.finds = self.steps = self.longest = self.links = self.lost = 0

    def find(self, v: int, jump: str | None = None) -> int:
        """Root of v; paths on the way are shortened as the variant says."""
        jump, p, path = jump or self.jump, self.p, [v]
        self.reads += 1
        nxt = p[v]
        while nxt < path[-1]:
            path.append(nxt)
            self.reads += 1
            nxt = p[nxt]
        root, n = path[-1], len(path) - 1
        self.finds += 1
        self.steps += n
        self.longest = max(self.longest, n)
        if jump == "skip":
            change = [(path[i], path[i + 2]) for i in range(n - 1)]
        elif jump == "alternate":
            change = [(path[i], path[i + 2]) for i in range(0, n - 1, 2)]
        elif jump == "full":
            change = [(x, root) for x in path[: max(0, n - 1)]]
            self.reads += n  # the second traversal
        elif jump == "single":
            change = [(v, root)] if n > 1 else []
        else:
            change = []
        for x, to in change:
            p[x] = to
        self.writes += len(change)
        return root

    def add(self, n: int, lo: list[int], hi: list[int]) -> None:
        """All edges of a graph on 0..n-1, in list order."""
        self.marks = [time.perf_counter()]
        self.p = p = list(range(n))
        if self.start != "own_id":
            for a, b in zip(lo, hi, strict=True):
                self.reads += 1
                if (p[b] == b) if self.start == "first_smaller" else (a < p[b]):
                    self.links += p[b] == b
                    p[b] = a
                    self.writes += 1
        self.marks.append(time.perf_counter())
        carried, root = -1, -1
        for a, b in zip(lo, hi, strict=True):
            if b != carried:
                carried, root = b, self.find(b)
            other = self.find(a)
            while other != root:
                low, high = min(other, root), max(other, root)
                self.reads += 1
                if p[high] == high:
                    p[high] = low
                    self.writes += 1
                    self.links += 1
                    other = root = low
                else:
                    self.lost += 1
                    other, root = (p[high], root) if high == other else (other, p[high])
        self.marks.append(time.perf_counter())

    def flatten(self) -> list[int]:
        p = self.p
        for v in range(len(p)):
            if self.final == "single":
                root = self.find(v, "none")
                if p[v] != root:
                    p[v] = root
                    self.writes += 1
            elif self.final == "full":
                self.find(v, "full")
            else:
                while p[p[v]] != p[v]:
                    self.find(v, "skip")
        self.marks.append(time.perf_counter())
        return p

    def seconds(self) -> dict[str, float]:
        """What start, compute and flatten took."""
        return dict(zip(("start", "compute", "flatten"), (b - a for a, b in zip(self.marks, self.marks[1:], strict=False)), strict=True))

    def counters(self) -> dict[str, float]:
        return {"reads": self.reads, "writes": self.writes, "finds": self.finds, "path_mean": self.steps / max(1, self.finds), "path_max": self.longest, "links": self.links, "retries": self.lost}


def columns(batches: Iterator[pa.RecordBatch], *names: str) -> list[np.ndarray]:
    got = [[b.column(b.schema.get_field_index(n)).to_numpy(zero_copy_only=False) for n in names] for b in batches if b.num_rows]
    return [np.concatenate([g[i] for g in got]) if got else np.zeros(0, np.int64) for i in range(len(names))]


def forest(every: int, start: str = "first_smaller", jump: str = "skip", final: str = "single"):
    """For mapInArrow: edges (lo, hi) in, a spanning forest (lo = root, hi = member) of the task's edges out.

    Edges are folded in whenever `every` have come, so a task holds its vertices and one block of edges.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo = hi = np.zeros(0, np.int64)
        held: list[pa.RecordBatch] = []
        n = 0

        def fold():
            a, b = columns(held, "lo", "hi")
            ids, root = contract(np.concatenate([lo, a]), np.concatenate([hi, b]), start, jump, final)
            return root[root != ids], ids[root != ids]

        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= every:
                (lo, hi), held, n = fold(), [], 0
        lo, hi = fold()
        for i in range(0, len(lo), 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(lo[i : i + (1 << 16)]), pa.array(hi[i : i + (1 << 16)])], ["lo", "hi"])

    return run


def scalar(start: str, jump: str, final: str, counters: bool = False):
    """For mapInArrow on one task: ordered edges (lo, hi) in, labels (v, p) or the counters out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = columns(batches, "lo", "hi")
        ids, at = np.unique(np.concatenate([lo, hi]), return_inverse=True)
        k = Scalar(start, jump, final)
        k.add(len(ids), at[: len(lo)].tolist(), at[len(lo) :].tolist())
        p = k.flatten()
        if counters:
            got = k.counters()
            yield pa.RecordBatch.from_arrays([pa.array(list(got)), pa.array([float(x) for x in got.values()])], ["name", "value"])
        else:
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[np.array(p, np.int64)] if len(ids) else ids)], ["v", "p"])

    return run


def profiled(kinds: list[tuple[str, str, str]], runs: int):
    """For mapInArrow on one task: ordered edges in; for each (start, jump, final) its counters and median seconds out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = columns(batches, "lo", "hi")
        ids, at = np.unique(np.concatenate([lo, hi]), return_inverse=True)
        a, b = at[: len(lo)].tolist(), at[len(lo) :].tolist()
        for kind in kinds:
            took = []
            for _ in range(runs):
                k = Scalar(*kind)
                k.add(len(ids), a, b)
                k.flatten()
                took.append(k.seconds())
            got = k.counters() | {f"s_{n}": float(np.median([t[n] for t in took])) for n in took[0]}
            got["seconds"] = float(np.median([sum(t.values()) for t in took]))
            same = pa.array([":".join(kind)] * len(got))
            yield pa.RecordBatch.from_arrays([same, pa.array(list(got)), pa.array([float(x) for x in got.values()])], ["variant", "name", "value"])

    return run
