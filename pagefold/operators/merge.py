"""Merging two sets of frequency entries with load balance, on arrays. No Spark here: tasks and tests call it alike.

A set is (digests sorted ascending, counts, owners). Entries in one set only have no choice of owner and weigh on it
first; then shared entries, in the order of their digests, go to the less loaded of their two owners, the right one if
equal; their counts add up; at last the ``threshold`` entries of greatest count, least digest first, stay.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np

from pagefold.model import DedupConfig


class Entries(NamedTuple):
    h: np.ndarray
    c: np.ndarray
    owner: np.ndarray

    def take(self, which: np.ndarray) -> Entries:
        return Entries(self.h[which], self.c[which], self.owner[which])


def empty(width: int = 20) -> Entries:
    return Entries(np.zeros(0, f"S{width}"), np.zeros(0, np.int64), np.zeros(0, np.int64))


def sorted_entries(h: np.ndarray, c: np.ndarray, owner: np.ndarray) -> Entries:
    order = np.argsort(h, kind="stable")
    return Entries(h[order], c[order], owner[order])


def truncate(e: Entries, cfg: DedupConfig) -> tuple[Entries, Entries]:
    """(kept in digest order, cut)."""
    if len(e.h) <= cfg.threshold:
        return e, e.take(np.zeros(0, np.int64))
    by = np.lexsort((e.h, -e.c))
    n = cfg.threshold
    if cfg.truncate == "drop_min_class":
        # All entries of the least count go at a time, until the rest fits.
        counts = e.c[by]
        n = len(by)
        while n > cfg.threshold:
            n = int(np.searchsorted(-counts[:n], -counts[n - 1], "left"))
    return e.take(np.sort(by[:n])), e.take(np.sort(by[n:]))


def _shared(left: Entries, right: Entries) -> tuple[np.ndarray, np.ndarray]:
    """Places of the common digests in either set."""
    if not len(left.h) or not len(right.h):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.minimum(np.searchsorted(right.h, left.h), len(right.h) - 1)
    inner = np.flatnonzero(right.h[at] == left.h)
    return inner, at[inner]


def balance(left: np.ndarray, right: np.ndarray, load: np.ndarray) -> np.ndarray:
    """Owner of each shared entry in turn; ``load`` is raised on the way. The one step that cannot be done in parallel."""
    now, out = load.tolist(), []
    for a, b in zip(left.tolist(), right.tolist()):
        r = a if now[a] < now[b] else b
        now[r] += 1
        out.append(r)
    load[:] = now
    return np.array(out, np.int64)


def merge_pair(left: Entries, right: Entries, cfg: DedupConfig, base: np.ndarray | None = None) -> tuple[Entries, np.ndarray]:
    """(merged and cut set, load carried on by cut entries; zero unless the configuration carries it)."""
    scale = cfg.ranks_per_host if cfg.load_scope == "host" else 1
    load = np.zeros(-(-cfg.n_ranks // scale), np.int64) if base is None else base.copy()
    inner_l, inner_r = _shared(left, right)
    only_l = np.delete(np.arange(len(left.h)), inner_l)
    only_r = np.delete(np.arange(len(right.h)), inner_r)
    owners_l, owners_r = left.owner[inner_l], right.owner[inner_r]
    if cfg.owner_policy == "lowest_rank":
        owner = np.minimum(owners_l, owners_r)
    else:
        if cfg.owner_policy != "shared_first":
            for alone in (left.owner[only_l], right.owner[only_r]):
                load += np.bincount(alone // scale, minlength=len(load))
        side = balance(owners_l // scale, owners_r // scale, load)
        owner = np.where((side == owners_l // scale) & (side != owners_r // scale), owners_l, owners_r)
    merged = sorted_entries(
        np.concatenate([left.h[only_l], right.h[only_r], left.h[inner_l]]),
        np.concatenate([left.c[only_l], right.c[only_r], left.c[inner_l] + right.c[inner_r]]),
        np.concatenate([left.owner[only_l], right.owner[only_r], owner]),
    )
    kept, cut = truncate(merged, cfg)
    carried = np.zeros_like(load) if base is None else base.copy()
    if cfg.load_memory == "carry":
        carried += np.bincount(cut.owner // scale, minlength=len(load))
    return kept, carried


def has_partner(node: int, level: int, n: int) -> bool:
    """Whether ``node`` of ``level`` (1: over leaves) joins two nodes below; an odd last node passes through."""
    return (2 * node + 1) << (level - 1) < n


def merge_subtree(below: dict[int, Entries], level: int, upto: int, cfg: DedupConfig) -> dict[int, Entries]:
    """Sets by node of ``level`` merged, a level at a time and in fixed order, to nodes of ``upto``.

    A node without rows still takes part: its partner's set is cut by that merge.
    """
    width = max((e.h.dtype.itemsize for e in below.values()), default=20)
    loads: dict[int, np.ndarray] = {}
    while level < upto:
        level += 1
        above: dict[int, Entries] = {}
        carried: dict[int, np.ndarray] = {}
        for node in sorted({k >> 1 for k in below}):
            left, right = below.get(2 * node, empty(width)), below.get(2 * node + 1, empty(width))
            if has_partner(node, level, cfg.n_ranks):
                known = [loads[k] for k in (2 * node, 2 * node + 1) if k in loads]
                base = np.sum(known, axis=0) if known else None
                above[node], carry = merge_pair(left, right, cfg, base)
                if cfg.load_memory == "carry":
                    carried[node] = carry
            else:
                above[node] = left
                if 2 * node in loads:
                    carried[node] = loads[2 * node]
        below, loads = above, carried
    return below
