"""Schedules of slices over a switched network: one sender at a time to a receiver, or all at once."""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np


@dataclass
class Schedule:
    makespan: float
    waits: float
    trace: list[tuple[float, float, int, int, float]] = field(default_factory=list)  # begin, end, from, to, cells


def moves_of(both: np.ndarray, home: np.ndarray) -> np.ndarray:
    """Cells from each site to each other one, of slices by unit and site."""
    k = both.shape[1]
    out = np.zeros((k, k))
    for site in range(k):
        out[site] = np.bincount(home, both[:, site], k)
        out[site, site] = 0
    return out


def simulate(moves: np.ndarray, rate: float = 1.0, policy: str = "locks", piece: float | None = None) -> Schedule:
    """How long the transfers take.

    'locks': a receiver takes one sender at a time; a sender whose next receiver is taken passes on to its next other one, and waits for the
    first release if all are. 'free': all at once, links shared evenly. A piece is what a lock is held for: a whole slice if not given.
    Sending and receiving overlap. No schedule is shorter than the busiest sender or receiver.
    """
    k = len(moves)
    if policy == "free":
        return _shared(moves.astype(float), rate)
    queues = [[(to, float(n)) for d in range(1, k) if (n := moves[site, to := (site + d) % k]) > 0] for site in range(k)]
    if piece:
        queues = [[(to, min(piece, n - at)) for to, n in q for at in np.arange(0, n, piece)] for q in queues]
    taken: list[int | None] = [None] * k
    events: list[tuple[float, int, int]] = []
    idle, since = set(), {}
    out = Schedule(0.0, 0.0)

    def start(site: int, now: float) -> bool:
        for i, (to, n) in enumerate(queues[site]):
            if taken[to] is None:
                queues[site].pop(i)
                taken[to] = site
                end = now + n / rate
                heapq.heappush(events, (end, site, to))
                out.trace.append((now, end, site, to, n))
                return True
        return False

    for site in range(k):
        if queues[site] and not start(site, 0.0):
            idle.add(site)
            since[site] = 0.0
    while events:
        now, site, to = heapq.heappop(events)
        out.makespan, taken[to] = now, None
        ready = sorted(idle, key=lambda s: (since[s], s))
        if queues[site]:
            ready.append(site)
        for s in ready:
            if start(s, now):
                if s in idle:
                    idle.discard(s)
                    out.waits += now - since.pop(s)
            elif s not in idle:
                idle.add(s)
                since[s] = now
    return out


def _shared(moves: np.ndarray, rate: float) -> Schedule:
    left, now, out = moves.copy(), 0.0, Schedule(0.0, 0.0)
    while (left > 1e-9).any():
        live = left > 1e-9
        sending, receiving = live.sum(axis=1), live.sum(axis=0)
        speed = np.where(live, rate / np.maximum(np.maximum(sending[:, None], receiving[None, :]), 1), 0.0)
        step = (left[live] / speed[live]).min()
        left = np.where(live, left - speed * step, 0.0)
        now += step
    out.makespan = now
    return out


def lower_bound(moves: np.ndarray, rate: float = 1.0) -> float:
    return float(max(moves.sum(axis=1).max(), moves.sum(axis=0).max())) / rate
