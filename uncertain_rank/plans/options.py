"""What a ranking query may ask for."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class PlanOptions:
    spatial: bool = True
    probabilistic: bool = True
    index: str = "none"  # or "tiles" (built for one query); a stored index is given to the engine
    tile_bound: str = "box"  # or "sphere"
    bounds_from: str = "region"  # or "samples"
    window: str = "ball"
    variant: str = "endpoint"
    slices: int = 10
    resolution: int = 10  # l
    rungs: int = 10  # n
    tie: str = "at_least"  # or "id"
    method: str = "samples"  # or "quadrature", "monte_carlo"
    distinct: bool = False
    pair_strategy: str = "auto"
    rescale: bool = False
    certain: bool = True  # drop candidates with k objects certainly above
    most_pairs: int = 1_000_000  # beyond so many of candidates and support, answers come from one scan of the support's samples

    def __post_init__(self) -> None:
        allowed = {
            "index": ("none", "tiles"), "tile_bound": ("box", "sphere"), "bounds_from": ("region", "samples"), "window": ("box", "box_tight", "ball"),
            "variant": ("independent", "endpoint", "tail", "best"), "tie": ("at_least", "id"), "method": ("samples", "quadrature", "monte_carlo"), "pair_strategy": ("auto", "broadcast", "bins"),
        }
        for name, values in allowed.items():
            if getattr(self, name) not in values:
                raise ValueError(f"{name} must be one of {values}")
        if self.most_pairs < 0:
            raise ValueError("most_pairs is at least 0")
        if self.slices < 1 or self.rungs < 1 or self.resolution < 1:
            raise ValueError("slices, rungs and resolution are at least 1")


AUTO = PlanOptions()
#: The published method as it stands: one interval per object, tightened boxes, unrelated bounds.
PAPER = PlanOptions(window="box_tight", variant="independent", slices=1, tile_bound="sphere", certain=False)
LINEAR = PlanOptions(spatial=False, probabilistic=False)
SPATIAL_ONLY = replace(PAPER, probabilistic=False)
PLANS = {"auto": AUTO, "paper": PAPER, "linear": LINEAR, "spatial": SPATIAL_ONLY}
