"""Settings of the engine, with the published values as defaults where there are any."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Config:
    window_panes: int = 5  #: panes in the sliding window
    alpha: float = 0.05  #: significance level of the chi-squared test
    delta: float = 0.1  #: least difference of supports that counts as large
    min_support: float = 0.05  #: an itemset is frequent above this
    merge_gap: float = 0.1  #: neighbouring bins merge if their measures differ by less
    phi_low: float = 0.2  #: bounds of the probability to check a pattern again
    phi_high: float = 0.8
    weights: tuple[float, float, float] = (1 / 3, 1 / 3, 1 / 3)  #: of age, change and votes; unnormalised on purpose
    v_max: int = 10  #: most up votes and most down votes that count
    v_min: int = 10
    overlap_threshold: float = 0.8  #: overlap of bins from which a change is drift
    reservoir_fraction: float = 0.1  #: of a pane that is kept as population sample
    reservoir_cap: int = 1_000_000  #: and at most so many rows of a pane
    min_expected: float = 5.0  #: least expected count for a chi-squared test
    max_level: int = 2  #: longest itemset
    max_depth: int = 4  #: most rounds of splitting
    cut: str = "median"  #: median, mean, midpoint or best_of_q
    purity: str = "ratio"  #: ratio, majority or gini
    cells: int = 256  #: rank cells of a feature that bins are found on; 0: exact medians, for small panes
    allow_nonbox: bool = False  #: let unions of bins that are no box merge
    trigger: str = "always"  #: or differs: slide supports only where the pane's differs
    expired: str = "reservoir"  #: or exact: where the support of the pane that leaves comes from
    draw: str = "combination"  #: or pattern: what is drawn to be checked again; combinations save their whole work
    orientation: str = "intent"  #: or as_printed: the sign of the score in the re-check probability
    bonferroni: bool = False
    seed: int = 7
    batch: int = 32  #: attribute combinations in one job
    expressions: int = 200  #: conditional counts in one aggregate

    def with_(self, **changes) -> Config:
        return replace(self, **changes)
