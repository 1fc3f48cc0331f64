"""What a run may choose: layout, trimming, skipping, writing, placement."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Layout:
    """Disjoint vertex sets; an edge lies with its source. ``of`` gives the partition of a vertex column."""

    parts: int
    of: Callable[[Column], Column]
    name: str


def layout_mod(parts: int, stride: int = 1) -> Layout:
    """Balanced over the keys; the division comes first, so kinds of vertices are spread as well."""
    return Layout(parts, lambda v: F.pmod(F.floor(v / stride).cast("bigint"), F.lit(parts)).cast("int"), "mod")


def layout_kind_mod(parts: int, stride: int = 16, kinds: int = 12) -> Layout:
    """Keeps kinds of vertices apart, so that whole kinds can be skipped."""
    return Layout(parts * kinds, lambda v: (F.pmod(v, F.lit(stride)) * parts + F.pmod(F.floor(v / stride).cast("bigint"), F.lit(parts))).cast("int"), "kind_mod")


def layout_range(parts: int, width: int) -> Layout:
    """Consecutive ids together; ids from ``parts * width`` on join the last set."""
    return Layout(parts, lambda v: F.least(F.floor(v / width), F.lit(parts - 1)).cast("int"), "range")


def layout_hash(parts: int) -> Layout:
    return Layout(parts, lambda v: F.pmod(F.xxhash64(v), F.lit(parts)).cast("int"), "hash")


def choose_parts(n_vertices: int, state_bytes: int, budget_bytes: int) -> int:
    """The fewest vertex sets whose state each fits the budget."""
    return max(1, -(-n_vertices * state_bytes // max(1, budget_bytes)))


@dataclass(frozen=True)
class TrimPolicy:
    """Whether the residual of an iteration is committed, from numbers known before anything is written."""

    name: str
    decide: Callable[[int, int, int], bool]

    @staticmethod
    def always() -> TrimPolicy:
        return TrimPolicy("always", lambda i, read, kept: True)

    @staticmethod
    def never() -> TrimPolicy:
        return TrimPolicy("never", lambda i, read, kept: False)

    @staticmethod
    def after(k: int) -> TrimPolicy:
        """From iteration ``k`` on."""
        return TrimPolicy(f"after {k}", lambda i, read, kept: i >= k)

    @staticmethod
    def when_kept_at_most(share: float) -> TrimPolicy:
        """When at most that share of the edges read would stay."""
        return TrimPolicy(f"kept <= {share}", lambda i, read, kept: kept <= share * read)

    @staticmethod
    def break_even(write_cost: float = 2.0, horizon: int = 3, job_edges: int = 0) -> TrimPolicy:
        """When what is dropped, over the iterations expected to follow, outweighs the writing of what stays.

        ``job_edges`` is what the job of writing itself costs, in edges that could be read meanwhile.
        """
        return TrimPolicy("break even", lambda i, read, kept: (read - kept) * horizon > kept * write_cost + job_edges)


@dataclass
class RunConfig:
    """Settings of a traversal; the defaults suit a first run at any size."""

    layout: Layout = field(default_factory=lambda: layout_mod(8))
    policy: TrimPolicy = field(default_factory=lambda: TrimPolicy.when_kept_at_most(0.75))
    #: ``visited``: drop edges of all visited sources; ``frontier``: only of those that have just fired; ``both_ends``: also edges into visited vertices.
    rule: str = "visited"
    #: None, ``no_updates`` (skip partitions that got no update) or ``no_new`` (those without a newly visited vertex).
    skip: str | None = None
    #: ``files`` or ``memory``.
    store: str = "files"
    #: ``async``: residuals are written in the background while updates are gathered; ``sync``: before the next iteration;
    #: ``single_pass``: one scan writes updates and residual side by side, and the gather waits for both.
    write: str = "sync"
    #: Seconds to wait for a background residual before it is cancelled; None waits for good.
    residual_timeout_s: float | None = 60.0
    #: Says which (iteration, partition) residuals count as cancelled; for tests and what-if runs.
    cancel_plan: Callable[[int, int], bool] | None = None
    #: Background writes under way before the loop waits.
    max_pending_writes: int = 4
    #: Parts of the active partitions that are written, waited for and cancelled together.
    write_groups: int = 1
    rows_per_file: int = 0
    #: One job for scatter and gather; otherwise updates are written between the two.
    fuse: bool = True
    #: Folders for residuals and updates in turn; None: the shared folder.
    volumes: list[str] | None = None
    #: Frontiers and visited sets up to so many rows are broadcast; larger ones are shuffled.
    broadcast_rows: int = 1_000_000
    #: Edges by source, degrees and levels by vertex lie in as many buckets, so that beyond ``broadcast_rows`` only updates
    #: move; 0: no buckets; None: as many as shuffle partitions if the edges are estimated above ``bucket_bytes``.
    buckets: int | None = None
    bucket_bytes: int = 4 << 30
    #: Upper bound of the bytes of edges that one task reads; None: the session's.
    max_partition_bytes: int | None = None
    #: Once so few edges are live, one task finishes all levels that are left, without parents; None: never.
    tail_edges: int | None = None
    max_level: int | None = None
    targets: list[int] | None = None
