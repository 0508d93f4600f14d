"""What a source and a scan are."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class SourceSpec:
    """A stream of instances with a category list that is known beforehand.

    ``consistent``: all entries of a candidate share one multiplier for each category; otherwise each entry and property
    gets its own degree, and the root mean square of these counts.
    """

    name: str
    props: tuple[str, ...] = ("-",)
    categories: tuple[str, ...] = ("-",)
    consistent: bool = False
    family: str | None = None  # poisson, gaussian, zip; None: classify


@dataclass(frozen=True)
class ScanConfig:
    sources: tuple[SourceSpec, ...]
    delta_d: float = 600.0  # diameter of the disc that holds a candidate's regions
    window_slots: int = 5  # slots of one scan
    span_slots: int = 2  # consecutive slots that a candidate may cover
    max_entries: int = 16  # regions times slots of a candidate; 2^n - 1 subsets
    slots_per_day: int = 12
    df: str = "categories"  # of a consistent source: its fixed number of categories, or "one"
    dominance: str = "strict"  # or "pareto"
    bound: str = "max"  # sound; "rms" is the lossy one
    emit: str = "final"  # members of the final skyline, or "on_insert"
    floor: float = 1e-3  # least multiplier of the matched Gaussian, least rate
    options: dict = field(default_factory=dict, hash=False, compare=False)
