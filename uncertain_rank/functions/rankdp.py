"""Count polynomials: how likely it is that j of some independent objects lie above.

State entry j (from 0) is the probability that exactly j objects are above; only
the first k entries are kept.  One fold step adds an object that is above with
probability g.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

VARIANTS = ("independent", "endpoint", "tail", "best")


def _unit(k: int) -> Column:
    return F.array(F.lit(1.0), *[F.lit(0.0)] * (k - 1))


def _step(state: Column, stay: Column, rise: Column) -> Column:
    """state[j] * stay + state[j-1] * rise"""
    return F.transform(state, lambda x, j: x * stay + F.when(j > 0, F.get(state, j - 1)).otherwise(0.0) * rise)


def count_poly(g: Column, k: int) -> Column:
    """ARRAY<DOUBLE> of above-probabilities -> the first k count probabilities."""
    return F.aggregate(g, _unit(k), lambda s, x: _step(s, 1 - x, x))


def top1(g: Column) -> Column:
    """The chance that none is above: the product of the below-probabilities."""
    return F.aggregate(g, F.lit(1.0), lambda s, x: s * (1 - x))


def interval_poly(pairs: Column, k: int, variant: str = "endpoint") -> Column:
    """ARRAY<STRUCT<g_lo, g_hi>> -> STRUCT<lo, hi> of arrays that bracket each count probability.

    ``independent`` treats the two uses of g in a step as unrelated; ``endpoint``
    uses that a step is linear in g; ``tail`` uses that low counts get less likely
    as any g grows; ``best`` is the intersection.
    """
    if variant not in VARIANTS:
        raise ValueError(f"variant must be one of {VARIANTS}")
    if variant == "best":
        parts = [interval_poly(pairs, k, v) for v in VARIANTS[:3]]
        join = lambda field, f: F.transform(parts[0][field], lambda x, j: f(x, F.get(parts[1][field], j), F.get(parts[2][field], j)))
        return F.struct(join("lo", F.greatest).alias("lo"), join("hi", F.least).alias("hi"))
    if variant == "tail":
        many = count_poly(F.transform(pairs, lambda p: p["g_hi"]), k)
        few = count_poly(F.transform(pairs, lambda p: p["g_lo"]), k)
        upto = lambda a, j: F.aggregate(F.slice(a, 1, j), F.lit(0.0), lambda s, x: s + x)  # noqa: E731  P(count < j)
        lo = F.transform(many, lambda x, j: F.greatest(F.lit(0.0), upto(many, j + 1) - upto(few, j)))
        hi = F.transform(many, lambda x, j: F.least(F.lit(1.0), upto(few, j + 1) - upto(many, j)))
        return F.struct(lo.alias("lo"), hi.alias("hi"))

    def fold(s: Column, p: Column) -> Column:
        a, b = p["g_lo"], p["g_hi"]
        if variant == "independent":
            lo, hi = _step(s["lo"], 1 - b, a), _step(s["hi"], 1 - a, b)
        else:
            mix = lambda state, g, j: F.get(state, j) * (1 - g) + F.when(j > 0, F.get(state, j - 1)).otherwise(0.0) * g
            lo = F.transform(s["lo"], lambda x, j: F.least(mix(s["lo"], a, j), mix(s["lo"], b, j)))
            hi = F.transform(s["hi"], lambda x, j: F.greatest(mix(s["hi"], a, j), mix(s["hi"], b, j)))
        return F.struct(lo.alias("lo"), F.transform(hi, lambda x: F.least(x, F.lit(1.0))).alias("hi"))

    return F.aggregate(pairs, F.struct(_unit(k).alias("lo"), _unit(k).alias("hi")), fold)


def fourier(rows: DataFrame, keys: list[str], g: str, k: int, frequencies: int) -> DataFrame:
    """Count probabilities by sums over frequencies; ``frequencies`` odd and above the number of objects.

    Plain sums, so partial aggregation applies: keys..., pr ARRAY<DOUBLE>.
    """
    wave = F.explode(F.sequence(F.lit(0), F.lit(frequencies - 1))).alias("l")
    angle = F.lit(6.283185307179586) * F.col("l") / F.lit(frequencies)
    real, imag = 1 - F.col(g) + F.col(g) * F.cos(angle), F.col(g) * F.sin(angle)
    size = F.greatest(real * real + imag * imag, F.lit(1e-300))
    sums = rows.select(*keys, g, wave).groupBy(*keys, "l").agg(F.sum(0.5 * F.log(size)).alias("m"), F.sum(F.atan2(imag, real)).alias("a"))
    turn = lambda j: F.exp("m") * F.cos(F.col("a") - angle * F.lit(j)) / F.lit(frequencies)
    return sums.groupBy(*keys).agg(F.array(*[F.sum(turn(j)) for j in range(k)]).alias("pr"))


def poly_product(a: np.ndarray, b: np.ndarray, k: int) -> np.ndarray:
    """Merge of two count polynomials, cut to k entries; associative and commutative."""
    return np.convolve(a, b)[:k]


def poly_of(g: np.ndarray, k: int) -> np.ndarray:
    out = np.zeros(k)
    out[0] = 1.0
    for x in g:
        out[1:] = out[1:] * (1 - x) + out[:-1] * x
        out[0] *= 1 - x
    return out


def merged_poly(rows: DataFrame, keys: list[str], g: str, k: int, salts: int = 16) -> DataFrame:
    """Count polynomial of any number of rows: partial polynomials by salt, then their product.

    No task sees more than a salt's share of a group; keys..., pr ARRAY<DOUBLE>.
    """
    kept = rows.select(*keys, F.col(g).alias("g"), F.pmod(F.xxhash64(*rows.columns), F.lit(salts)).alias("salt"))
    fields = {f.name: f.dataType.simpleString() for f in kept.schema.fields}
    schema = ", ".join(f"`{c}` {fields[c]}" for c in keys)

    def part(pdf: pd.DataFrame) -> pd.DataFrame:
        return pdf[keys].head(1).assign(p=[poly_of(pdf["g"].to_numpy(float), k)])

    def whole(pdf: pd.DataFrame) -> pd.DataFrame:
        out = np.eye(1, k)[0]
        for p in pdf["p"]:
            out = poly_product(out, np.asarray(p, float), k)
        return pdf[keys].head(1).assign(pr=[np.pad(out, (0, k - len(out)))])

    return kept.groupBy(*keys, "salt").applyInPandas(part, f"{schema}, p array<double>").groupBy(*keys).applyInPandas(whole, f"{schema}, pr array<double>")


def count_poly_batches(k: int):
    """Arrow UDF form of ``count_poly`` for long arrays."""

    @F.pandas_udf("array<double>")
    def udf(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for arrays in batches:
            yield arrays.map(lambda g: poly_of(np.asarray(g, float), k))

    return udf
