"""The options of the adaptive walk."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from math import floor


def apgp_terms(a: float, d: float, r: float, limit: int, first_index: int = 1) -> list[int]:
    """Rounded terms of a linear plus a geometric series, rising strictly, up to the first over limit."""
    out: list[int] = []
    i = first_index
    while not out or out[-1] <= limit:
        term = max(floor(a + i * d + a * r**i), out[-1] + 1 if out else 1)
        out.append(term)
        i += 1
    return out


@dataclass(frozen=True)
class WalkPolicy:
    """P1 to P10; max_cluster_size is the cap on a cluster's nodes."""

    max_cluster_size: int = 400
    start: str = "max_degree"  # P1: max_degree, min_degree
    spreaders: str = "all"  # P2: all, single
    spread: tuple[int, int] = (1, 2)  # P3: share that leaves a node
    apgp: tuple[float, float, float] = (2, 7, 1.5)  # P4
    steps: tuple[int, ...] | None = None  # P4: explicit batch ends
    max_steps: int | None = None  # P5: the cap if None
    f: int | None = 500  # P6: active nodes per cap; None is unbounded
    on_cap: str = "finish"  # P7: finish, end_batch, freeze
    compaction: str = "naive_tiny"  # P8: naive_tiny, none, adjacent
    cocitation: tuple[int, int] | None = None  # P9: (min_citations, min_common)
    abandoned: str = "aware"  # P10: none, post, aware
    tie: str = "largest"
    min_cluster_size: int = 1
    must_contain_start: bool = False
    first_index: int = 1
    tiny_max: int | None = None
    volume_scope: str = "component"  # what the other side of a cut is: the rest of the start's component, or of the graph

    def __post_init__(self) -> None:
        allowed = {"start": ("max_degree", "min_degree"), "spreaders": ("all", "single"), "on_cap": ("finish", "end_batch", "freeze"), "compaction": ("naive_tiny", "none", "adjacent"), "abandoned": ("none", "post", "aware"), "tie": ("largest", "smallest"), "volume_scope": ("component", "graph")}
        for name, values in allowed.items():
            if getattr(self, name) not in values:
                raise ValueError(f"{name} must be one of {values}")
        p, q = self.spread
        if not 0 < p <= q:
            raise ValueError("spread must lie in (0, 1]")
        if self.max_cluster_size < 1 or self.min_cluster_size < 1 or (self.f is not None and self.f < 1):
            raise ValueError("sizes must be positive")

    @property
    def step_limit(self) -> int:
        return self.max_steps if self.max_steps is not None else self.max_cluster_size

    @property
    def active_cap(self) -> int | None:
        return None if self.f is None else self.f * self.max_cluster_size

    def batch_ends(self) -> Iterator[tuple[int, bool]]:
        """Steps at which batches end, and whether the term went over the step limit."""
        terms = list(self.steps) if self.steps else apgp_terms(*self.apgp, self.step_limit, self.first_index)
        for t in terms:
            yield min(t, self.step_limit), t > self.step_limit
            if t > self.step_limit:
                return

    def as_map(self) -> dict[str, str]:
        return {k: str(getattr(self, k)) for k in self.__dataclass_fields__}

    @classmethod
    def final(cls, max_cluster_size: int, **changes) -> WalkPolicy:
        """The settings of all comparisons."""
        return replace(cls(max_cluster_size=max_cluster_size), **changes)

    @classmethod
    def variants(cls, max_cluster_size: int, **base) -> dict[str, WalkPolicy]:
        """One change at a time to the final settings."""
        one = cls.final(max_cluster_size, **base)
        quarter = max(1, max_cluster_size // 4)
        changes: dict[str, dict] = {
            "final": {},
            "P1_min_degree": {"start": "min_degree"},
            "P2_single": {"spreaders": "single"},
            "P3_quarter": {"spread": (1, 4)},
            "P3_three_quarters": {"spread": (3, 4)},
            "P4_slow": {"apgp": (1, 1, 1.1)},
            "P4_every_step": {"steps": tuple(range(1, max_cluster_size + 1))},
            "P5_quarter": {"max_steps": quarter},
            "P6_one": {"f": 1},
            "P6_five": {"f": 5},
            "P7_end_batch": {"on_cap": "end_batch"},
            "P7_freeze": {"on_cap": "freeze"},
            "P8_none": {"compaction": "none"},
            "P8_adjacent": {"compaction": "adjacent"},
            "P9_cocitation": {"cocitation": (3, 2)},
            "P10_none": {"abandoned": "none"},
            "P10_post": {"abandoned": "post"},
        }
        return {k: replace(one, **v) for k, v in changes.items()}
