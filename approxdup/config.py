"""Settings of the engine's methods."""

from __future__ import annotations

from dataclasses import dataclass, field

from .functions.kernels import Scoring
from .functions.text import KeySpec, NameRules

FIELDS = ("key", "author", "title", "proceeding")


@dataclass(frozen=True)
class MatchConfig:
    threshold: float = 0.7
    threshold_op: str = "ge"
    """``ge``: a score at the threshold matches; ``gt``: it must exceed it."""
    rule: str = "mean"
    """mean | all | any | weighted | single: how five similarities decide."""
    weights: dict[str, float] = field(default_factory=dict)
    """For ``weighted``: weight by criterion (key, author, title, proceeding, year)."""
    field: str = "title"
    """For ``single``: the criterion that decides."""
    empty: str = "zero"
    """An empty side: ``zero``, ``skip`` (left out of the rule) or ``both_one``."""
    authors: str = "joined"
    """``joined``: author lists are compared as one string; ``best_pairing``: each author of the shorter
    list with the one most like them in the other, on average."""
    scoring: Scoring = Scoring()
    prune: bool = True
    """Leave a pair as soon as upper bounds rule it out; never changes a result."""

    def __post_init__(self) -> None:
        if self.threshold_op not in ("ge", "gt") or self.rule not in ("mean", "all", "any", "weighted", "single") or self.empty not in ("zero", "skip", "both_one") or self.authors not in ("joined", "best_pairing"):
            raise ValueError("unknown matching option")


@dataclass(frozen=True)
class QueueConfig:
    size: int = 10
    membership: str = "identity"
    """identity | content | cluster: when a record counts as already in the queue."""
    on_match: str = "all"
    """all | first: go on comparing after a match or not."""
    overflow: str = "strict"
    """strict holds ``size`` entries, lenient one more before it evicts."""
    entry: str = "record"
    """record | cluster: entries are records or sets of a cluster's representatives."""
    representatives: int = 1
    promote: bool = False
    """A match moves its entry to the top."""

    def __post_init__(self) -> None:
        if self.size < 1 or self.membership not in ("identity", "content", "cluster") or self.on_match not in ("all", "first") or self.overflow not in ("strict", "lenient") or self.entry not in ("record", "cluster"):
            raise ValueError("unknown queue option")

    @property
    def most(self) -> int:
        return self.size + (self.overflow == "lenient")


@dataclass(frozen=True)
class PipelineConfig:
    names: NameRules | None = NameRules()
    """None: author names are compared as they are."""
    key: KeySpec = KeySpec()
    order: str = "key"
    """key | id: sorted by the created key, or in order of arrival."""
    queue: QueueConfig = QueueConfig()
    match: MatchConfig = MatchConfig()
    chunks: int | None = None
    stitch: str = "exact"
    """exact: chunks agree with one serial scan; none: chunks stand alone."""
    warmup: int = 2
    grouping: str = "closure"
    survivor: str = "max_year"
