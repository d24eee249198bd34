"""How far a preset function can go on an object, given where the query's score is."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from uncertain_rank.functions.vectors import dot, norm

MODES = ("box", "box_tight", "ball")


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda s, x: s + x)


def _box(center: Column, radius: Column, w: Column, v: Column, s: Column, upper: bool, tight: bool) -> Column:
    """Bound of v . x where w . x = s and x lies in the ball's box: s - sum (w - v) x, term by term."""
    axes = F.transform(F.arrays_zip(center.alias("c"), w.alias("w"), v.alias("v")), lambda a: F.struct(a["w"].alias("w"), a["v"].alias("v"), (a["c"] - radius).alias("lo"), (a["c"] + radius).alias("hi")))
    if tight:
        most = _sum(F.transform(axes, lambda a: F.greatest(a["w"] * a["lo"], a["w"] * a["hi"])))
        least = _sum(F.transform(axes, lambda a: F.least(a["w"] * a["lo"], a["w"] * a["hi"])))

        def narrowed(a: Column) -> Column:
            # the coordinate when all the others take their largest and least terms
            one = (s - (most - F.greatest(a["w"] * a["lo"], a["w"] * a["hi"]))) / a["w"]
            two = (s - (least - F.least(a["w"] * a["lo"], a["w"] * a["hi"]))) / a["w"]
            lo = F.when(a["w"] == 0, a["lo"]).otherwise(F.greatest(a["lo"], F.least(one, two)))
            hi = F.when(a["w"] == 0, a["hi"]).otherwise(F.least(a["hi"], F.greatest(one, two)))
            return F.struct(a["w"].alias("w"), a["v"].alias("v"), lo.alias("lo"), F.greatest(lo, hi).alias("hi"))

        axes = F.transform(axes, narrowed)
    pick = F.least if upper else F.greatest
    return s - _sum(F.transform(axes, lambda a: pick((a["w"] - a["v"]) * a["lo"], (a["w"] - a["v"]) * a["hi"])))


def _box_axes(center: Column, radius: Column, w: Column, v: Column, s: Column, upper: bool, tight: bool, d: int) -> Column:
    """The same bound with the axes written out, so that it compiles to plain arithmetic."""
    ends = [(center[j] - radius, center[j] + radius) for j in range(d)]
    if tight:
        terms = [(F.least(w[j] * lo, w[j] * hi), F.greatest(w[j] * lo, w[j] * hi)) for j, (lo, hi) in enumerate(ends)]
        least, most = (sum((t[i] for t in terms[1:]), terms[0][i]) for i in (0, 1))
        narrow = []
        for j, (lo, hi) in enumerate(ends):
            one, two = (s - (most - terms[j][1])) / w[j], (s - (least - terms[j][0])) / w[j]
            low = F.when(w[j] == 0, lo).otherwise(F.greatest(lo, F.least(one, two)))
            narrow.append((low, F.greatest(low, F.when(w[j] == 0, hi).otherwise(F.least(hi, F.greatest(one, two))))))
        ends = narrow
    pick = F.least if upper else F.greatest
    out = s
    for j, (lo, hi) in enumerate(ends):
        out = out - pick((w[j] - v[j]) * lo, (w[j] - v[j]) * hi)
    return out


def _ball(center: Column, radius: Column, w: Column, v: Column, s: Column, upper: bool, d: int | None = None) -> Column:
    """Exact: least v . x over the ball's part with w . x >= s; largest over that with w . x <= s."""
    size, middle = norm(w, d), dot(v, center, d)
    along = dot(v, w, d) / size
    across = F.sqrt(F.greatest(dot(v, v, d) - along * along, F.lit(0.0)))
    a = F.greatest(-radius, F.least(radius, (s - dot(w, center, d)) / size))
    free = radius * along / F.greatest(norm(v, d), F.lit(1e-300))  # where the unbounded optimum lies along w
    rim = F.sqrt(F.greatest(radius * radius - a * a, F.lit(0.0))) * across
    if upper:
        return F.when(free <= a, middle + radius * norm(v, d)).otherwise(middle + a * along + rim)
    return F.when(-free >= a, middle - radius * norm(v, d)).otherwise(middle + a * along - rim)


def window(center: Column, radius: Column, w: Column, v: Column, s_low: Column, s_high: Column, mode: str = "ball", d: int | None = None) -> tuple[Column, Column]:
    """fv_minus (least preset score where the query's is at least ``s_low``) and fv_plus (largest where it is at most ``s_high``).

    ``box_tight`` falls back to ``box`` when a weight is negative: its bound is
    proved for one score only, and only with positive weights does it move with it.
    """
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    spread = radius * norm(w, d)
    low = F.greatest(s_low, dot(w, center, d) - spread)
    high = F.least(s_high, dot(w, center, d) + spread)
    if mode == "ball":
        return _ball(center, radius, w, v, low, False, d), _ball(center, radius, w, v, high, True, d)
    box = (lambda s, upper, tight: _box_axes(center, radius, w, v, s, upper, tight, d)) if d else (lambda s, upper, tight: _box(center, radius, w, v, s, upper, tight))
    loose = box(low, False, False), box(high, True, False)
    if mode == "box":
        return loose
    signed = F.exists(w, lambda x: x < 0) | F.exists(v, lambda x: x < 0)
    tight = box(low, False, True), box(high, True, True)
    return F.when(signed, loose[0]).otherwise(tight[0]), F.when(signed, loose[1]).otherwise(tight[1])
