"""Quality classifier with hierarchical empirical Bayes over sites.

A logistic model on simple counts of a text's bytes and words gives each document
a probability of being good.  Hosts, and paths within hosts, have their own good
shares: a host's share is shrunk toward the corpus's, a path's toward its host's,
each by a prior strength that the method of moments finds from how much more the
shares differ than chance would make them.  Labels count where there are any, the
model's probabilities elsewhere; a document's own part is left out of the shares
that judge it.  The final log-odds are the document's, with the corpus's prior
replaced by that of its path.

The model is fitted on at most ``sample_rows`` labelled documents, those of the
smallest hash, and ``SAME_ID`` rows of an id (by the texts' hash); all sums over sites
cover every document.  Rows that repeat are documents of their own, an empty table
gives an empty result, and columns other than the four named are not read.  Without labels of both
kinds every document has probability 1.  Null and empty texts have all-zero
counts; null hosts and paths are values of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import materialise, small_batches, small_or_plain
from uncertain_rank.llm.textbytes import pieces, prefix_hash, span_hash, utf8, words

_KINDS = np.zeros(256, np.uint8)
for _k, _chars in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz", b"0123456789", b" \t\r\f\v", b"\n", b".,;:'\"()-", b"!?", b"#$%&*@^~=+", b"|<>{}[]\\/_`"), 1):
    _KINDS[list(_chars)] = _k
_KINDS[128:] = 10
N_FEATURES = 13
PRIOR_BYTES = 60  # short texts say little: shares are of this many bytes more
PRIOR_WORDS = 10
SAME_ID = 4  # rows of one id that the model is fitted on


def features(texts: pa.Array) -> np.ndarray:
    """Shares of ten kinds of bytes, log of the length, mean word length, and share of words like the one before, for each text."""
    raw, offsets = utf8(texts)
    n, size = len(offsets) - 1, np.diff(offsets)
    text = np.repeat(np.arange(n), size)
    tally = np.bincount(text * 11 + _KINDS[raw], minlength=11 * n).reshape(n, 11)
    starts, stops, first = words(raw, offsets)
    lengths = np.diff(np.concatenate([[0], np.cumsum(stops - starts)])[first])
    out = np.zeros((n, N_FEATURES))
    own = span_hash(prefix_hash(raw), starts, stops)
    again = np.zeros(len(own) + 2, np.int64)
    again[2:-1] = own[1:] == own[:-1]
    again[first[:-1] + 1] = 0  # a text's first word has none before it
    again = np.diff(np.cumsum(again)[first])
    out[:, :10] = tally[:, 1:] / (size + PRIOR_BYTES)[:, None]
    out[:, 10] = np.log1p(size)
    out[:, 11] = lengths / np.maximum(np.diff(first), 1)
    out[:, 12] = again / (np.diff(first) + PRIOR_WORDS)
    return out


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 25) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Centre, scale and coefficients (the last is the constant) of a ridge logistic model, by Newton steps."""
    centre, scale = x.mean(0), x.std(0) + 1e-9
    z = np.column_stack([(x - centre) / scale, np.ones(len(x))])
    w, penalty = np.zeros(z.shape[1]), np.diag([ridge] * x.shape[1] + [1e-6])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + penalty, z.T @ (y - p) - penalty @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return centre, scale, w


def _prior_strength(groups: DataFrame, mean: Column | float, good: str, total: str) -> float:
    """How many documents a group's prior is worth: the extra spread of group shares around ``mean``, by moments."""
    m = F.col(mean) if isinstance(mean, str) else F.lit(mean)
    share = F.col(good) / F.col(total)
    row = groups.agg(F.sum(F.col(total) * (share - m) ** 2).alias("spread"), F.sum(m * (1 - m)).alias("chance"), F.sum(F.col(total) * m * (1 - m)).alias("full"), F.sum(total).alias("n")).first()
    if not row["n"] or not row["full"]:
        return 1.0
    between = max((row["spread"] - row["chance"]) / row["n"], 1e-6)
    return float(np.clip(row["full"] / row["n"] / between - 1, 1.0, 1e6))


def judge(
    docs: DataFrame, labels: DataFrame, host: Column, path: Column, doc_id: str = "doc_id", text: str = "text", quality: str = "quality", sample_rows: int = 20_000, least: float = 0.5,
) -> DataFrame:
    """doc_id, host, path, doc_probability, host_share, path_share, probability and kept, one row per document."""
    small_batches(docs.sparkSession)
    known = labels.where(F.col(quality).isNotNull() & F.col(doc_id).isNotNull()).groupBy(F.col(doc_id).alias("__id")).agg(F.avg(F.col(quality).cast("double")).alias("__y"))
    chosen = known.orderBy(F.xxhash64("__id"), "__id").limit(sample_rows)
    rows = docs.select(F.col(doc_id).alias("__id"), host.cast("string").alias("host"), path.cast("string").alias("path"), F.col(text).alias("text"))

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text"):
            x = features(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], names=["y", "x"])

    few = Window.partitionBy("__id").orderBy(F.xxhash64("text"), "text")
    once = rows.select("__id", "text").join(F.broadcast(chosen), "__id").withColumn("place", F.row_number().over(few)).where(F.col("place") <= SAME_ID)
    taught = once.select("__y", "text").mapInArrow(listed, "y double, x array<double>").toPandas()
    y = taught["y"].to_numpy(float) if len(taught) else np.zeros(0)
    model = fit(np.stack(taught["x"].to_numpy()), y) if len(y) and 0 < y.mean() < 1 else None

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text"):
            p = np.ones(batch.num_rows)
            if model is not None:
                centre, scale, w = model
                z = (features(batch.column(3)) - centre) / scale
                p = 1 / (1 + np.exp(-np.clip(z @ w[:-1] + w[-1], -30, 30)))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(p)], names=["__id", "host", "path", "p"])

    kind = dict(rows.dtypes)["__id"]
    scored = rows.mapInArrow(score, f"__id {kind}, host string, path string, p double")
    told = materialise(scored.join(known, "__id", "left").select("__id", "host", "path", "p", F.coalesce("__y", "p").alias("v")), "scored")
    paths = materialise(told.groupBy("host", "path").agg(F.sum("v").alias("path_good"), F.count(F.lit(1)).alias("path_n")), "paths")
    hosts = paths.groupBy("host").agg(F.sum("path_good").alias("host_good"), F.sum("path_n").alias("host_n"))
    whole = hosts.agg(F.sum("host_good").alias("g"), F.sum("host_n").alias("n")).first()
    prior = min(max(((whole["g"] or 0) + 0.5) / ((whole["n"] or 0) + 1), 1e-6), 1 - 1e-6)
    host_strength = _prior_strength(hosts, prior, "host_good", "host_n")
    sites = paths.join(hosts.withColumnRenamed("host", "__host"), F.col("host").eqNullSafe(F.col("__host"))).drop("__host")
    sites = materialise(sites.withColumn("host_mean", (F.col("host_good") + host_strength * prior) / (F.col("host_n") + host_strength)), "sites")
    path_strength = _prior_strength(sites, "host_mean", "path_good", "path_n")
    joined = told.alias("d").join(small_or_plain(sites, 200_000).alias("s"), F.col("d.host").eqNullSafe(F.col("s.host")) & F.col("d.path").eqNullSafe(F.col("s.path")))
    host_share = (F.col("host_good") - F.col("v") + host_strength * prior) / (F.col("host_n") - 1 + host_strength)
    path_share = (F.col("path_good") - F.col("v") + path_strength * host_share) / (F.col("path_n") - 1 + path_strength)
    bound = lambda c: F.least(F.greatest(c, F.lit(1e-6)), F.lit(1 - 1e-6))
    logit = lambda c: F.log(bound(c) / (1 - bound(c)))
    odds = logit(F.col("p")) - F.lit(float(np.log(prior / (1 - prior)))) + logit(path_share)
    out = joined.select(F.col("__id").alias("doc_id"), F.col("d.host").alias("host"), F.col("d.path").alias("path"), F.round("p", 9).alias("doc_probability"), F.round(host_share, 9).alias("host_share"), F.round(path_share, 9).alias("path_share"), F.round(1 / (1 + F.exp(-odds)), 9).alias("probability"))
    return out.withColumn("kept", F.col("probability") >= least)
