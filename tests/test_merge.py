"""The merge kernel against a dictionary version, the worked example, and properties of the tree."""

from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pagefold.model import DedupConfig
from pagefold.operators import merge


def own(sets):
    return {r: merge.Entries(np.array(sorted(h), "S20"), np.ones(len(h), np.int64), np.full(len(h), r, np.int64)) for r, h in sets.items() if h}


def reduced(sets, cfg, step=None):
    level, nodes = 0, own(sets)
    while level < cfg.levels:
        upto = min(cfg.levels, level + (step or cfg.levels))
        groups: dict[int, dict] = {}
        for k, e in nodes.items():
            groups.setdefault(k >> (upto - level), {})[k] = e
        nodes = {}
        for below in groups.values():
            nodes |= merge.merge_subtree(below, level, upto, cfg)
        level = upto
    e = nodes.get(0, merge.empty())
    return {h.decode(): (int(c), int(o)) for h, c, o in zip(e.h, e.c, e.owner)}


def by_dictionary(sets, n, threshold):
    """Straight from the description, with dictionaries."""
    nodes = {r: {h: (1, r) for h in hs} for r, hs in sets.items()}
    level = 0
    while (1 << level) < n:
        level += 1
        above = {}
        for k in range(((n - 1) >> level) + 1):
            left, right = nodes.get(2 * k, {}), nodes.get(2 * k + 1, {})
            if (2 * k + 1) << (level - 1) >= n:
                above[k] = left
                continue
            load, out = dict.fromkeys(range(n), 0), {}
            for side, other in ((left, right), (right, left)):
                for h, (c, o) in side.items():
                    if h not in other:
                        out[h] = (c, o)
                        load[o] += 1
            for h in sorted(left.keys() & right.keys()):
                (c1, a), (c2, b) = left[h], right[h]
                o = a if load[a] < load[b] else b
                load[o] += 1
                out[h] = (c1 + c2, o)
            above[k] = dict(sorted(out.items(), key=lambda x: (-x[1][0], x[0]))[:threshold])
        nodes = above
    return nodes.get(0, {})


EXAMPLE = {0: "abcf", 1: "bcd", 2: "cde", 3: "ade"}


@pytest.mark.parametrize(
    ("threshold", "expected"),
    [(9, "a2@3 b2@1 c3@2 d3@3 e2@2 f1@0"), (4, "a2@3 b2@1 c3@2 d3@3"), (3, "a2@0 b2@1 c2@1")],
)
def test_worked_example(threshold, expected):
    got = reduced({r: set(h) for r, h in EXAMPLE.items()}, DedupConfig(n_ranks=4, threshold=threshold))
    assert " ".join(f"{h}{c}@{o}" for h, (c, o) in sorted(got.items())) == expected


def test_three_ranks():
    got = reduced({0: set("abc"), 1: set("bcd"), 2: set("ade")}, DedupConfig(n_ranks=3, threshold=9))
    assert got == {"a": (2, 2), "b": (2, 1), "c": (2, 0), "d": (2, 1), "e": (1, 2)}


SETS = st.integers(1, 9).flatmap(lambda n: st.tuples(st.just(n), st.dictionaries(st.integers(0, n - 1), st.sets(st.sampled_from("abcdefghijklmnop"), max_size=10), max_size=n)))


@settings(max_examples=200, deadline=None)
@given(SETS, st.integers(0, 12))
def test_like_dictionaries(case, threshold):
    n, sets = case
    cfg = DedupConfig(n_ranks=n, threshold=threshold)
    got = reduced(sets, cfg)
    assert got == by_dictionary(sets, n, threshold)
    for step in (1, 2, 3):
        assert reduced(sets, cfg, step) == got
    assert all(h in sets.get(o, ()) for h, (_, o) in got.items())  # owners hold what they own
    assert all(c <= sum(h in s for s in sets.values()) for h, (c, _) in got.items())
    assert n < 2 or len(got) <= threshold


def test_options():
    sets = {r: set("abcdef") for r in range(4)}
    shared = reduced(sets, DedupConfig(n_ranks=4, threshold=9, owner_policy="lowest_rank"))
    assert {o for _, o in shared.values()} == {0}
    even = reduced(sets, DedupConfig(n_ranks=4, threshold=9))
    loads = np.bincount([o for _, o in even.values()], minlength=4)
    assert loads.max() - loads.min() <= 1
    # All counts are equal: dropping the whole least class leaves nothing.
    assert reduced({0: {"a"}, 1: {"b"}}, DedupConfig(n_ranks=2, threshold=1, truncate="drop_min_class")) == {}
    hosts = reduced(sets, DedupConfig(n_ranks=4, threshold=9, load_scope="host", ranks_per_host=2))
    assert abs(sum(o < 2 for _, o in hosts.values()) - 3) <= 1
    carried = reduced({0: set("abx"), 1: set("aby"), 2: set("ab"), 3: set("ab")}, DedupConfig(n_ranks=4, threshold=2, load_memory="carry"))
    assert set(carried) == {"a", "b"} and all(o in (2, 3) for _, o in carried.values())


@pytest.mark.parametrize("bad", [{"n_ranks": 0}, {"threshold": -1}, {"owner_policy": "x"}, {"truncate": "x"}])
def test_bad_configuration(bad):
    with pytest.raises(ValueError):
        DedupConfig(**bad)
