"""Replay of the asynchronous protocol on one group: thresholds, messages, survivors."""

from __future__ import annotations

from strataset.functions import kernels


def simulate(tasks: list[list[float]], k: int, bins: int = 10, batch: int = 28, push: bool = True) -> dict:
    """Tasks take turns of `batch` records, publish a histogram after each and adopt the newest cut.

    Returns answer, messages, shipped (records sent to the reducer) and trace of
    (step, task, cut). The answer does not depend on the schedule.
    """
    board, buffers, cuts = kernels.TripleList(), [[] for _ in tasks], [float("inf")] * len(tasks)
    at, messages, trace, step = [0] * len(tasks), 0, [], 0
    while any(a < len(t) for a, t in zip(at, tasks, strict=True)):
        for j, t in enumerate(tasks):
            fresh = 0
            while at[j] < len(t) and fresh < batch:
                w = t[at[j]]
                at[j] += 1
                if w <= cuts[j]:
                    buffers[j].append(w)
                    fresh += 1
                    if len(buffers[j]) > k:
                        buffers[j].remove(max(buffers[j]))
                        cuts[j] = min(cuts[j], max(buffers[j]))
            if not fresh:
                continue
            step += 1
            messages += 1
            board.replace(j, kernels.equi_depth(buffers[j], bins))
            new = board.threshold(k)
            if new is not None:
                messages += len(tasks) if push else 0
                trace.append((step, j, new))
            for i in range(len(tasks)) if push else [j]:
                cuts[i] = min(cuts[i], board.posted)
                buffers[i] = [w for w in buffers[i] if w <= cuts[i]]
    shipped = sorted(w for b in buffers for w in b)
    return {"answer": shipped[:k], "messages": messages, "shipped": len(shipped), "trace": trace}


def update_batch(scan_rate: float, comm_rate: float, messages: int = 5) -> float:
    """Records to scan between updates so that the store keeps up."""
    return messages * scan_rate / comm_rate
