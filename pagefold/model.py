"""Configuration and the schemas that the stages exchange."""

from __future__ import annotations

from dataclasses import dataclass, replace

#: Pages of one checkpoint; (ckpt_id, rank, region, obj, page_no) is unique. ``obj`` orders the objects of a region.
PAGES = "ckpt_id int, rank int, region string, obj bigint, page_no bigint, content binary, n_bytes int"
#: Frequency entries and popular sets: ``c`` counts processes (a lower bound once a merge has cut), ``owner`` stores.
ENTRIES = "ckpt_id int, node int, h binary, c bigint, owner int"
#: More popular entries than this are joined by shuffle, not broadcast (about 40 bytes each).
MAX_BROADCAST_ENTRIES = 1 << 21

OWNER_POLICIES = ("least_load", "shared_first", "lowest_rank", "hash_mod", "post", "oracle_greedy")


@dataclass(frozen=True)
class DedupConfig:
    """Parameters of a checkpoint. ``threshold``: entries that each merge keeps; ``levels_per_stage``: tree levels a task merges."""

    n_ranks: int = 8
    page_size: int = 4096
    threshold: int = 1 << 17
    hash_fn: str = "sha1"
    owner_policy: str = "least_load"
    ranks_per_host: int = 1
    levels_per_stage: int = 3
    truncate: str = "exact"  # or drop_min_class: drops whole classes of least count, an ablation
    truncate_leaves: bool = False
    load_scope: str = "rank"  # or host
    load_memory: str = "reset"  # or carry: entries that a merge cut still weigh on their owner
    verify_content: bool = False

    def __post_init__(self) -> None:
        if self.n_ranks < 1 or self.page_size < 1 or self.threshold < 0 or self.levels_per_stage < 1 or self.ranks_per_host < 1:
            raise ValueError("n_ranks, page_size, levels_per_stage and ranks_per_host must be positive, threshold not negative")
        if self.owner_policy not in OWNER_POLICIES or self.truncate not in ("exact", "drop_min_class") or self.load_scope not in ("rank", "host") or self.load_memory not in ("reset", "carry"):
            raise ValueError("unknown option")

    @property
    def levels(self) -> int:
        return (self.n_ranks - 1).bit_length()

    def but(self, **changes) -> DedupConfig:
        return replace(self, **changes)
