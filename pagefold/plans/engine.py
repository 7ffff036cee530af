"""A whole checkpoint."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from pagefold.functions.hashing import digest, find_collisions, with_digest
from pagefold.model import DedupConfig
from pagefold.operators import collective, local, references
from pagefold.session import cut_lineage, shared_path
from pagefold.sources import writer


@dataclass(frozen=True)
class CheckpointResult:
    manifest: DataFrame
    popular: DataFrame
    digests: DataFrame


def checkpoint(pages: DataFrame, cfg: DedupConfig, collective_stage: bool = True, keep_digests: bool = False, adaptive: float | None = None) -> CheckpointResult:
    """Pages to a manifest: local stage, collective reduction, rewriting. Without the second: local-only.

    ``keep_digests`` writes the digest table once to the shared folder; for large inputs, whose contents would
    otherwise be read and hashed for each use. ``adaptive``: the threshold is chosen from the pages themselves, as the
    number of digests of which each saves at least that many copies; the configured one is its upper bound.
    """
    if cfg.verify_content:
        from pyspark.sql import functions as F

        if (found := find_collisions(pages, digest(F.col("content"), cfg.hash_fn)).limit(1).count()) > 0:
            raise ValueError(f"{found} digest stands for different contents")
    digests = with_digest(pages, cfg.hash_fn)
    if keep_digests:
        path = shared_path(pages.sparkSession, "digests")
        digests.write.parquet(path)
        digests = pages.sparkSession.read.schema(digests.schema).parquet(path)
    refs = local.local_dedup(digests)
    hashes = local.local_hashes(digests)
    if adaptive is not None:
        cfg = cfg.but(threshold=min(cfg.threshold, collective.choose_threshold(hashes, adaptive)))
    top = collective.popular_set(hashes, cfg)
    if keep_digests and collective_stage:
        top = cut_lineage(top)
    if collective_stage:
        refs = references.apply_popular(refs, top, cfg)
    return CheckpointResult(references.manifest(refs), top, digests)


def write(pages: DataFrame, cfg: DedupConfig, path: str, fmt: str = "parquet", collective_stage: bool = True, adaptive: float | None = None, options: dict[str, str] | None = None) -> CheckpointResult:
    """A checkpoint on storage. Digests and popular set are kept, so that neither is made twice for the manifest."""
    done = checkpoint(pages, cfg, collective_stage, True, adaptive)
    store = writer.contents(pages, cfg, done.popular if collective_stage else None)
    ckpts = [r[0] for r in done.digests.select("ckpt_id").distinct().collect()]
    writer.write_checkpoint(pages, done.manifest, path, cfg, fmt, options, store, ckpts)
    return done
