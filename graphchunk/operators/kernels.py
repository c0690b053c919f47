"""Label propagation inside one task, on numpy arrays: the local passes of a chunk, or a whole run on a small graph.

The arithmetic (hash, ties, sub-rounds) is that of the DataFrame engine, so both give the same labels.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..functions.mix import mix_np


@dataclass
class Csr:
    """Rows of neighbours: vertex ids ``ids`` (sorted), rows ``ptr``, neighbours as positions ``nbr`` with weights ``w``."""

    ids: np.ndarray
    ptr: np.ndarray
    nbr: np.ndarray
    w: np.ndarray

    @staticmethod
    def of(src: np.ndarray, dst: np.ndarray, w: np.ndarray, ids: np.ndarray | None = None) -> "Csr":
        ids = np.unique(np.concatenate((src, dst))) if ids is None else ids
        s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
        order = np.lexsort((d, s))
        return Csr(ids, np.append(0, np.cumsum(np.bincount(s, minlength=len(ids)))), d[order], np.asarray(w, float)[order])

    def degree(self) -> np.ndarray:
        return np.diff(self.ptr)

    def rows(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row numbers within ``at``, positions in nbr) of all entries of the rows ``at``."""
        n = self.ptr[at + 1] - self.ptr[at]
        row = np.repeat(np.arange(len(at)), n)
        return row, np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.ptr[at], n)


def vote(g: Csr, labels: np.ndarray, at: np.ndarray, tie: str, seed: int, step: int) -> np.ndarray:
    """New labels of the vertices ``at``; labels are positions or ids, one per vertex of g."""
    row, pos = g.rows(at)
    if not len(row):
        return labels[at]
    their = labels[g.nbr[pos]]
    order = np.lexsort((their, row))
    row, their, w = row[order], their[order], g.w[pos][order]
    head = np.flatnonzero(np.append(True, (row[1:] != row[:-1]) | (their[1:] != their[:-1])))
    cnt, row, their = np.add.reduceat(w, head), row[head], their[head]
    own = labels[at][row]
    keeps = np.zeros(len(row), np.int64) if tie == "redraw" else (their == own).astype(np.int64)
    rank = {"keep_min": -their, "keep_max": their}.get(tie)
    if rank is None:
        rank = -mix_np(their, mix_np(g.ids[at][row], step * 7919 + seed))
    best = np.lexsort((their, -rank, -keeps, -cnt, row))
    first = np.flatnonzero(np.append(True, row[best][1:] != row[best][:-1]))
    out = labels[at].copy()
    out[row[best][first]] = their[best][first]
    return out


def local_pass(g: Csr, labels: np.ndarray, at: np.ndarray, order: str, batches: int, tie: str, seed: int, step: int) -> int:
    """One local pass over the vertices ``at``, in place; returns the number of changed labels."""
    changed = 0
    if order == "async":
        for v in at[np.argsort(mix_np(g.ids[at], step * 1009 + seed), kind="stable")]:
            one = np.array([v])
            new = vote(g, labels, one, tie, seed, step)
            changed += int(new[0] != labels[v])
            labels[v] = new[0]
        return changed
    parts = [at] if order == "sync" else [at[mix_np(g.ids[at], step * 1009 + seed) % batches == b] for b in range(batches)]
    if order == "sides":
        parts = [at[g.ids[at] % 2 == s] for s in (0, 1)]
    for part in parts:
        new = vote(g, labels, part, tie, seed, step)
        changed += int((new != labels[part]).sum())
        labels[part] = new
    return changed


def modularity(g: Csr, labels: np.ndarray) -> float:
    _, c = np.unique(labels, return_inverse=True)
    src = np.repeat(np.arange(len(g.ids)), g.degree())
    total = g.w.sum()
    if not total:
        return 0.0
    volume = np.bincount(c[src], weights=g.w)
    inside = g.w[c[src] == c[g.nbr]].sum()
    return float(inside / total - (volume**2).sum() / total**2)


@dataclass
class Run:
    labels: np.ndarray
    status: str
    ledger: list[dict] = field(default_factory=list)


def propagate(
    g: Csr, chunk: np.ndarray, local_cap: int | None = 1, max_iter: int = 100, schedule: str = "sequential", order: str = "batches", batches: int = 4, tie: str = "keep_hash", seed: int = 0,
    stop=None, chunk_order: str = "fixed", start: np.ndarray | None = None,
) -> Run:
    """A whole run; ``stop(ledger)`` may end it early.  Ledger rows: one per sweep with updates, local passes, edges read,
    ghost labels sent (changed labels times foreign chunks that read them), q and label count."""
    labels = (g.ids if start is None else start).astype(np.int64).copy()
    chunks = int(chunk.max()) + 1 if len(chunk) else 0
    members = [np.flatnonzero(chunk == c) for c in range(chunks)]
    cap = local_cap or 10_000
    src = np.repeat(np.arange(len(g.ids)), g.degree())
    foreign = np.unique(np.stack((g.nbr, chunk[src])).T[chunk[src] != chunk[g.nbr]], axis=0) if len(src) else np.zeros((0, 2), int)
    readers = np.bincount(foreign[:, 0], minlength=len(g.ids)) if len(foreign) else np.zeros(len(g.ids), int)
    run, seen = Run(labels, "max_iter"), {labels.tobytes()}
    for sweep in range(max_iter):
        before, frozen = labels.copy(), labels.copy()
        updates, passes, read = 0, 0, 0
        turn = range(chunks) if chunk_order == "fixed" else np.argsort(mix_np(np.arange(chunks), sweep + seed))
        if schedule == "concurrent":  # half of the chunks against labels frozen at the start, then the others
            side = mix_np(np.arange(chunks), sweep + 1) % 2
            turn = np.argsort(side, kind="stable")
        for place, c in enumerate(turn):
            at = members[c]
            if schedule == "concurrent" and place and side[c] != side[turn[place - 1]]:
                frozen = labels.copy()
            mine = labels if schedule == "sequential" else frozen.copy()
            for k in range(cap):
                moved = local_pass(g, mine, at, order, batches, tie, seed, (sweep * chunks + int(c)) * cap + k)
                updates, passes, read = updates + moved, passes + 1, read + int(g.degree()[at].sum())
                if not moved:
                    break
            if mine is not labels:
                labels[at] = mine[at]
        run.ledger.append({"sweep": sweep, "updates": updates, "local_iters": passes, "edges": read, "ghosts": int(readers[before != labels].sum()), "q": modularity(g, labels), "labels": len(np.unique(labels))})
        if not updates:
            run.status = "converged"
            break
        if schedule == "sequential" and labels.tobytes() in seen:
            run.status = "cycled"
            break
        seen.add(labels.tobytes())
        if stop is not None and stop(run.ledger):
            run.status = "stopped"
            break
    run.labels = labels
    return run


def explicit_chunks(g: Csr, chunks: int, tolerance: float = 0.05, rounds: int = 8, seed: int = 0) -> np.ndarray:
    """The balanced partition with few cut edges of :func:`partition.explicit`, for a graph that fits one task."""
    deg, n = g.degree(), len(g.ids)
    before = np.cumsum(deg) - deg
    now = np.minimum(before * chunks // max(1, int(deg.sum())), chunks - 1)
    src = np.repeat(np.arange(n), deg)
    most_v, most_e = (1 + tolerance) * n / chunks, (1 + tolerance) * deg.sum() / chunks
    for r in range(rounds):
        cell, inverse = np.unique(src * chunks + now[g.nbr], return_inverse=True)
        weight, v, there = np.bincount(inverse, weights=g.w), cell // chunks, cell % chunks
        stay = np.zeros(n)
        stay[v[there == now[v]]] = weight[there == now[v]]
        best = np.lexsort((there, -weight, v))
        best = best[np.append(True, v[best][1:] != v[best][:-1])] if len(best) else best
        gain = weight[best] - stay[v[best]]
        best = best[(gain > 0) & (mix_np(g.ids[v[best]], seed + 31 * r) % 2 == r % 2)]
        gain = weight[best] - stay[v[best]]
        best = best[np.lexsort((v[best], -gain, there[best]))]
        who, to = v[best], there[best]
        head = np.flatnonzero(np.append(True, to[1:] != to[:-1])) if len(to) else np.zeros(0, int)
        size = np.diff(np.append(head, len(to)))
        total = np.append(0, np.cumsum(deg[who]))
        nth, load = np.arange(len(to)) - np.repeat(head, size) + 1, total[1:] - np.repeat(total[head], size)
        ok = (nth + np.bincount(now, minlength=chunks)[to] <= most_v) & (load + np.bincount(now, weights=deg, minlength=chunks)[to] <= most_e)
        if not ok.any():
            break
        now[who[ok]] = to[ok]
    return now


def h_index(row: np.ndarray, value: np.ndarray, rows: int) -> np.ndarray:
    """Per row the largest h such that h of its values are at least h."""
    order = np.lexsort((-value, row))
    r, x = row[order], value[order]
    first = np.searchsorted(r, np.arange(rows))
    out = np.zeros(rows, np.int64)
    np.maximum.at(out, r, np.minimum(x, np.arange(len(r)) - first[r] + 1))
    return out


def compute(g: Csr, chunk: np.ndarray, program: str, local_cap: int = 1, max_iter: int = 100, damping: float = 0.85) -> Run:
    """PageRank (``pagerank``) or coreness (``kcore``) chunk by chunk; later chunks see earlier chunks' values."""
    n, deg = len(g.ids), g.degree()
    values = np.full(n, 1.0 / max(1, n)) if program == "pagerank" else deg.astype(np.int64)
    members = [np.flatnonzero(chunk == c) for c in range(int(chunk.max()) + 1 if n else 0)]
    run = Run(values, "max_iter")
    for sweep in range(max_iter):
        updates, passes, read = 0, 0, 0
        for at in members:
            row, pos = g.rows(at)
            for _ in range(local_cap):
                if program == "pagerank":
                    sums = np.bincount(row, weights=(values / np.maximum(deg, 1))[g.nbr[pos]], minlength=len(at))
                    new = (1 - damping) / n + damping * (sums + values[deg == 0].sum() / n)
                else:
                    new = np.minimum(values[at], h_index(row, values[g.nbr[pos]], len(at)))
                moved = int((new != values[at]).sum())
                values[at] = new
                updates, passes, read = updates + moved, passes + 1, read + len(row)
                if not moved:
                    break
        run.ledger.append({"sweep": sweep, "updates": updates, "local_iters": passes, "edges": read})
        if not updates:
            run.status = "converged"
            break
    run.labels = values
    return run
