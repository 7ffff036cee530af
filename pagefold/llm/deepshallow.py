"""Deep-shallow ordering of fixed-length suffixes, on whole arrays.

Shallow: a multikey quicksort on the first machine words, eight bytes at a time, until groups are small or tied to the
shallow depth. Deep: what is left in a group mostly shares a long prefix; for all groups at once blind tries are built
breadth first. A trie node stores only how far its members agree (found against one member, without ordering the bytes
before it) and the word that they branch on; leaves that never branch are equal strings.
"""

from __future__ import annotations

import numpy as np

#: Groups up to this size go to the tries at once.
SMALL = 8


def as_words(rows: np.ndarray) -> np.ndarray:
    """Byte rows (m x n, n a multiple of 8) as big-endian words, which order as the bytes do."""
    return rows.view(">u8").astype(np.uint64).reshape(len(rows), -1)


def _shallow(words: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, group starts) by multikey quicksort: all groups larger than ``SMALL`` are cut in three at once.

    A group's pivot is the median of three of its words at the group's depth; the part that equals it goes one word
    deeper. Groups that have reached ``depth``, and small ones, are left as they are.
    """
    m = len(words)
    at, begin, level = np.arange(m), np.zeros(m, bool), np.zeros(m, np.int64)
    begin[0] = True
    live = at.copy() if m > SMALL else at[:0]
    while len(live):
        starts = np.flatnonzero(begin[live])
        sizes = np.diff(np.append(starts, len(live)))
        word = words[at[live], level[live]]
        x, y, z = word[starts], word[starts + sizes // 2], word[starts + sizes - 1]
        pivot = np.repeat(np.maximum(np.minimum(x, y), np.minimum(np.maximum(x, y), z)), sizes)
        side = (word >= pivot).astype(np.int8) + (word > pivot)
        group = np.repeat(np.arange(len(starts)), sizes)
        new = np.argsort(3 * group + side, kind="stable")
        at[live], side = at[live][new], side[new]
        level[live] = level[live][new] + (side == 1)
        begin[live[1:]] |= side[1:] != side[:-1]
        # Groups that are done leave; a live group is one run of neighbours.
        starts = np.flatnonzero(begin[live])
        sizes = np.diff(np.append(starts, len(live)))
        live = live[np.repeat((sizes > SMALL) & (level[live[starts]] < depth), sizes)]
    return at, begin


def order(words: np.ndarray, shallow: int = 2) -> tuple[np.ndarray, np.ndarray]:
    """(order of the rows, run number of each place in that order): equal rows share a run. Ties keep the input order."""
    m, n = words.shape
    if not m:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at, begin = _shallow(words, min(shallow, n))
    run = np.cumsum(begin) - 1
    # Places whose group is tied and not yet known to be equal throughout.
    sizes = np.bincount(run)
    live = np.flatnonzero(sizes[run] > 1)
    settled = np.zeros(m, bool)
    while len(live):
        own = run[live]
        first = np.ones(len(live), bool)
        first[1:] = own[1:] != own[:-1]
        group = np.cumsum(first) - 1
        starts = np.flatnonzero(first)
        member, lead = at[live], at[live[starts]][group]
        differs = words[member] != words[lead]
        depth = np.where(differs.any(1), differs.argmax(1), n)
        skip = np.minimum.reduceat(depth, starts)  # how far the members of each node agree
        open_ = skip[group] < n
        settled[live[~open_]] = True
        live, group, member = live[open_], group[open_], member[open_]
        if not len(live):
            break
        branch = words[member, skip[group]]
        new = np.lexsort((np.arange(len(live)), branch, group))
        at[live] = member[new]
        branch, group = branch[new], group[new]
        cut = np.zeros(len(live), bool)
        cut[1:] = (group[1:] == group[:-1]) & (branch[1:] != branch[:-1])
        begin[live[cut]] = True
        run = np.cumsum(begin) - 1
        sizes = np.bincount(run)
        live = live[sizes[run[live]] > 1]
    return at, run
