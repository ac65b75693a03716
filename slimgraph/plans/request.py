"""What is asked for: lengths, width, threshold and how to count."""

from __future__ import annotations

from dataclasses import dataclass, field
from enum import Enum


class Support(str, Enum):
    EMBEDDINGS = "embeddings"
    TRANSACTIONS = "transactions"
    MIN_IMAGE = "min_image"
    DISJOINT_GREEDY = "disjoint_greedy"

    @property
    def anti_monotone(self) -> bool:
        """A larger pattern never has more. Only such a measure may prune intermediates."""
        return self in (Support.TRANSACTIONS, Support.MIN_IMAGE)


@dataclass(frozen=True)
class Limits:
    """Guard rails; a result that met one says complete=False."""

    max_edges: int | None = None
    max_rounds: int | None = None
    max_embeddings: int | None = None
    seconds: float | None = None


@dataclass(frozen=True)
class MiningRequest:
    """length is exact; l_min with l_max (None: no bound) is a family; longest asks for the longest backbones.

    delta None leaves the width free. prune: 'sound' prunes intermediates only under an
    anti-monotone support; 'published' always. mode: 'published', 'complete' or 'tree'. emit: 'all', 'closed', 'maximal'."""

    length: int | None = None
    l_min: int | None = None
    l_max: int | None = None
    longest: bool = False
    delta: int | None = 1
    sigma: int = 2
    support: Support = Support.EMBEDDINGS
    mode: str = "complete"
    prune: str = "sound"
    emit: str = "all"
    engine: str = "auto"
    anchored: bool = False
    limits: Limits = field(default_factory=Limits)

    def __post_init__(self):
        if sum((self.length is not None, self.l_min is not None, self.longest)) != 1:
            raise ValueError("give exactly one of length, l_min and longest")
        if self.sigma < 1 or (self.length is not None and self.length < 1) or (self.delta is not None and self.delta < 0):
            raise ValueError("sigma and length must be positive, delta not negative")
        for name, known in (("mode", ("published", "complete", "tree")), ("prune", ("sound", "published")), ("emit", ("all", "closed", "maximal")), ("engine", ("auto", "dataflow", "colocated"))):
            if getattr(self, name) not in known:
                raise ValueError(f"{name} must be one of {known}")

    @property
    def prunes(self) -> bool:
        return self.prune == "published" or self.support.anti_monotone


def path_plan(length: int) -> list[tuple[str, int]]:
    """Steps to length: 'edges' 1, 'double' to each power of two, then at most one 'merge' with its overlap in edges."""
    steps, reached = [("edges", 1)], 1
    while 2 * reached <= length:
        reached *= 2
        steps.append(("double", reached))
    if reached < length:
        steps.append(("merge", 2 * reached - length))
    return steps
