"""Which method to take."""

from __future__ import annotations

from dataclasses import dataclass

from ..config import Machine
from ..operators import placement
from . import costmodel

FAMILY = {"static": "none", "relocate": "resolution", "relocate_gated": "resolution", "interleave": "avoidance", "local_first": "avoidance"}


@dataclass(frozen=True)
class Stats:
    """sigma: skew degree of the static placement. fragment_sigma: of the rows' first nodes."""

    sigma: float
    fragment_sigma: float = 0.0


def degree(loads: list[float]) -> float:
    hot, n = max(loads, default=0.0), len(loads)
    return 1 - (sum(loads) - hot) / (n - 1) / hot if hot and n > 1 else 0.0


def stats_of(tagged, static: str = "mod", hot_sigma: float = 0.0) -> Stats:
    p = tagged.p
    home = placement.static_homes(p.buckets, p.nodes, static, hot_sigma)
    loads = [0.0] * p.nodes
    for b, size in tagged.sizes().items():
        loads[home[b]] += size
    return Stats(degree(loads), degree(tagged.fragments()))


def choose(stats: Stats, machine: Machine | None = None, rule: str = "paper") -> str:
    """static, relocate, local_first or interleave. `paper`: by bands of skew; `model`: the least modelled time; `minimax`: the least
    regret over all skews, where sigma is not known."""
    m = machine or Machine()
    if rule == "paper":
        if stats.sigma < 0.2:
            return "static"
        if stats.sigma <= 0.6:
            return "relocate"
        return "interleave" if stats.fragment_sigma > 0.5 and m.network >= m.disk else "local_first"
    share = costmodel.hot_share(stats.fragment_sigma, m.nodes)
    if rule == "minimax":
        grid = [i / 20 for i in range(20)]
        regret = {}
        for name in ("static", "relocate", "local_first", "interleave"):
            regret[name] = max(costmodel.total(name, s, m) - min(costmodel.total(o, s, m) for o in ("static", "relocate", "local_first", "interleave")) for s in grid)
        return min(regret, key=lambda k: (regret[k], list(regret).index(k)))
    found = predicted(stats, m, share)
    # ties: static before gated moving, local_first before interleave
    order = ["static", "relocate", "local_first", "interleave"]
    best = min(order, key=lambda k: (round(found[k], 9), order.index(k)))
    return best


def predicted(stats: Stats, m: Machine, share: float | None = None) -> dict[str, float]:
    out = {"static": costmodel.total("static", stats.sigma, m), "relocate": costmodel.total("relocate_gated", stats.sigma, m)}
    for name in ("local_first", "interleave"):
        out[name] = costmodel.total(name, stats.sigma, m, fragment_share=share)
    return out
