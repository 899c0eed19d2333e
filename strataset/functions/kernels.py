"""Bottom-k, histogram and threshold kernels; numpy and Arrow only."""

from __future__ import annotations

import heapq
import math

import numpy as np
import pyarrow as pa


class BottomK:
    """The k lowest (weight, reference) pairs of a scan, with counts of what maintaining them cost."""

    def __init__(self, k: int):
        self.k, self.heap, self.inserts, self.comparisons = k, [], 0, 0

    def offer(self, w: float, ref) -> bool:
        self.comparisons += 1
        if len(self.heap) < self.k:
            heapq.heappush(self.heap, (-w, ref))
        elif w < self.max():
            heapq.heapreplace(self.heap, (-w, ref))
        else:
            return False
        self.inserts += 1
        return True

    def max(self) -> float:
        return -self.heap[0][0] if len(self.heap) >= self.k else float("inf")

    def items(self) -> list[tuple[float, object]]:
        return sorted((-w, r) for w, r in self.heap)

    def merge(self, other: BottomK) -> BottomK:
        for w, r in other.items():
            self.offer(w, r)
        return self


def expected_inserts(n: int, k: int) -> float:
    """In random order item i > k enters with probability k / i."""
    return min(n, k) + k * sum(1 / i for i in range(k + 1, n + 1))


def equi_depth(ws, b: int) -> list[tuple[float, int]]:
    """(upper bound, count) of at most b bins whose bounds are values of the data."""
    ws = sorted(ws)
    step = -(-len(ws) // b) if ws else 1
    return [(ws[min(i + step, len(ws)) - 1], min(step, len(ws) - i)) for i in range(0, len(ws), step)]


class TripleList:
    """Newest histogram of each task; threshold() is the least bound with k records known at or below it."""

    def __init__(self):
        self.rows: list[tuple[float, int, int]] = []
        self.posted = float("inf")

    def replace(self, task: int, hist: list[tuple[float, int]]) -> None:
        self.rows = sorted([r for r in self.rows if r[2] != task] + [(t, c, task) for t, c in hist if t <= self.posted])

    def threshold(self, k: int) -> float | None:
        total = 0
        for i, (t, c, _) in enumerate(self.rows):
            total += c
            if total >= k:
                self.rows = self.rows[: i + 1]
                if t < self.posted:
                    self.posted = t
                    return t
                return None
        return None


def draw_quota(sizes: list[int], k: int, seed) -> list[int]:
    """How many of a uniform sample of k each task holds: multivariate hypergeometric."""
    total = sum(sizes)
    if total <= k:
        return list(sizes)
    return np.random.default_rng(seed).multivariate_hypergeometric(sizes, k, method="marginals").tolist()


def quota_pmf(quotas: list[int], sizes: list[int]) -> float:
    """Probability that a uniform sample of sum(quotas) records takes that many from each task."""
    if any(q > n or q < 0 for q, n in zip(quotas, sizes, strict=True)):
        return 0.0
    choose = lambda n, q: math.lgamma(n + 1) - math.lgamma(q + 1) - math.lgamma(n - q + 1)
    return math.exp(sum(choose(n, q) for q, n in zip(quotas, sizes, strict=True)) - choose(sum(sizes), sum(quotas)))


def by_group(t: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(order, group codes in order, weights in order, start of each row's group) of a table sorted by gkey and w."""
    g = t.column("gkey").combine_chunks().dictionary_encode()
    g = (g.chunk(0) if isinstance(g, pa.ChunkedArray) else g).indices.fill_null(-1).to_numpy(zero_copy_only=False)
    w = t.column("w").to_numpy()
    order = np.lexsort((w, g))
    gs, ws = g[order], w[order]
    start = np.maximum.accumulate(np.where(np.concatenate(([True], gs[1:] != gs[:-1])), np.arange(len(gs)), 0))
    return order, gs, ws, start


def prune(t: pa.Table, k: int) -> pa.Table:
    """Of each gkey the rows with w at or below the k-th lowest; ties stay."""
    t = t.combine_chunks()
    if not t.num_rows:
        return t
    order, gs, ws, start = by_group(t)
    kth = np.minimum(start + k - 1, len(gs) - 1)
    keep = (np.arange(len(gs)) - start < k) | (ws <= np.where(gs[kth] == gs, ws[kth], np.inf))
    return t.take(pa.array(np.sort(order[keep])))


def prune_pct(t: pa.Table, p: float) -> pa.Table:
    """Of each gkey the rows within p per cent of the least w."""
    t = t.combine_chunks()
    if not t.num_rows:
        return t
    order, _, ws, start = by_group(t)
    return t.take(pa.array(np.sort(order[ws <= ws[start] + np.abs(ws[start]) * p / 100])))


def summaries(t: pa.Table, bins: int) -> dict[str, list]:
    """Near-equi-depth histogram [bound, count] of each gkey."""
    if not t.num_rows:
        return {}
    order, _, ws, start = by_group(t)
    heads = np.flatnonzero(start == np.arange(len(start)))
    names = t.column("gkey").take(pa.array(order[heads])).to_pylist()
    ends = np.append(heads[1:], len(ws))
    return {g: equi_depth(ws[a:b].tolist(), bins) for g, a, b in zip(names, heads.tolist(), ends.tolist(), strict=True)}


def buffered(cut, spill_rows: int):
    """mapInArrow: cut(table) whenever spill_rows have come; what stays beyond four times that goes to the shuffle early, the answer is unchanged."""

    def run(batches):
        held, grown = None, 0
        for b in batches:
            new = pa.Table.from_batches([b])
            held = new if held is None else pa.concat_tables([held, new])
            grown += b.num_rows
            if grown >= spill_rows:
                held, grown = cut(held), 0
                if held.num_rows > 4 * spill_rows:
                    yield from held.to_batches()
                    held = None
        if held is not None:
            yield from cut(held).to_batches()

    return run


def local_cut(k: int, spill_rows: int = 200_000):
    """mapInArrow: each task's own bottom-k sets. Columns gkey, w are read by name."""
    return buffered(lambda t: prune(t, k), spill_rows)


def local_pct(p: float, spill_rows: int = 200_000):
    """mapInArrow: of each gkey the rows within p per cent of the task's least w."""
    return buffered(lambda t: prune_pct(t, p), spill_rows)
