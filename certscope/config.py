"""Defaults of every method; each is a parameter of the method itself too."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Cleaning:
    phi: float = 0.8
    geocoder_quota: int = 100


@dataclass(frozen=True)
class Outliers:
    whisker: float = 1.5
    gesd_k: int = 10
    gesd_alpha: float = 0.05
    mad_cutoff: float = 3.5  # fixed value
    mad_scale: float = 0.6745
    settle_tolerance: float = 0.05


@dataclass(frozen=True)
class Clustering:
    k_range: tuple[int, int] = (1, 10)
    elbow_rule: str = "chord"
    scaling: str = "zscore"


@dataclass(frozen=True)
class RuleThresholds:
    min_support: float = 0.05
    min_confidence: float = 0.3
    min_lift: float = 1.0
    min_conviction: float = 1.0
    top_k: int = 20


CORRELATION_LIMIT = 0.5
QUANTILES = (4, 10)
LEVELS = ("city", "district", "neighbourhood", "building")

#: The five clustering attributes and the response, as columns of the cert view.
ATTRIBUTES = ("p_size", "l_discount", "l_tax", "l_quantity", "p_retailprice")
RESPONSE = "l_extendedprice"

#: Class edges of the case study (fixed values): the first interval is closed
#: at both ends, the others are open left and closed right.
FIXED_BINS = {
    "u_windows": ((1.1, 2.05, 2.45, 3.35, 5.5), ("Low", "Medium", "High", "Very high")),
    "u_opaque": ((0.15, 0.45, 0.65, 1.1), ("Low", "Medium", "High")),
    "etah": ((0.20, 0.60, 0.80, 1.1), ("Low", "Medium", "High")),
}
