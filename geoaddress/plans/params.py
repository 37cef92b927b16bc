"""Every choice that the methods leave open, with its default."""

from dataclasses import dataclass


@dataclass(frozen=True)
class Params:
    window: str = "dense"  #: reports of all 30 days, or ``sparse`` for the first 7
    names: str = "gold"  #: where the place's name comes from: the template (``gold``), the CRF's tags (``tagged``) or patterns (``rules``) on irregular texts
    eps: int = 300  #: micro-degrees
    min_pts: int = 5
    metric: str = "degrees"
    plan: str = "grouped"
    trip_gap_min: int = 180
    seq_gap_min: int = 120
    reach: str = "nearest"
    classes: tuple = (1,)
    delta_m: float = 300
    stay_m: float = 100
    stay_s: int = 120
    scope: str = "segment"  #: stays of segments, or of whole days and then filtered (``track``)
    share_m: float = 100
    min_support: object = 2
    near_m: float = 300
    mode: str = "contiguous"
    drift: int = 1  #: factor on the track's jitter, for robustness studies
    sparsity: int = 0  #: percent of track points that are dropped


DEFAULT = Params()
