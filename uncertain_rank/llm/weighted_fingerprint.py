"""Fingerprints by consistent weighted sampling.

A text is a weighted set: its word runs (five words, and the shorter runs that
begin the text), weighted by how often they come.  For each of ``samples``
independent draws a term of weight w has gamma variates r and c and a uniform b;
with t = floor(ln w / r + b) its value is ln c - r (t - b + 1), and the sample is
the pair (term, t) of the smallest value.  Two texts agree on a sample with
probability sum min(w) / sum max(w), the generalised Jaccard similarity.

The variates come from a fixed table of draws sorted by the value at weight one:
a term's hash for a sample is its place in the table (leading bits) followed by
what orders equal places.  So a term of weight one needs the hash alone, and
only heavier terms look their variates up.

Null counts as empty.  A text without words has the fingerprint of no terms, all
zero digits: likeness 1 to another such text and 0 to any other.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import small_batches
from uncertain_rank.llm.textbytes import distinct, mix64, shingles, utf8

_U = np.uint64
TABLE_BITS = 18
LOWEST = -(1 << 63)


class Sampler:
    def __init__(self, samples: int = 64, seed: int = 20_011):
        draws, size = np.random.default_rng(seed), 1 << TABLE_BITS
        r, c, b = draws.gamma(2, 1, size), draws.gamma(2, 1, size), draws.random(size)
        value = np.log(c) - r * (1 - b)
        order = np.argsort(value)
        self.r, self.c, self.b, self.value = r[order], np.log(c[order]), b[order], value[order]
        self.seeds = draws.integers(1, 1 << 63, samples, np.uint64) | _U(1)

    def signatures(self, terms: np.ndarray, weights: np.ndarray, index: np.ndarray) -> np.ndarray:
        """One row of 16-bit samples for each text; terms must differ within a text."""
        size, low = len(index) - 1, _U((1 << (64 - TABLE_BITS)) - 1)
        out = np.zeros((size, len(self.seeds)), np.uint16)
        full = np.flatnonzero(np.diff(index))
        heavy = np.flatnonzero(weights > 1)
        log_w = np.log(weights[heavy])
        for k, seed in enumerate(self.seeds):
            key = (terms ^ seed) * _MULTIPLIER
            key = (key ^ (key >> _U(32))) * seed
            key ^= key >> _U(29)
            if len(heavy):
                place = key[heavy] >> _U(64 - TABLE_BITS)
                r, b = self.r[place], self.b[place]
                t = np.floor(log_w / r + b)
                up = np.flatnonzero(t > 0)
                place = np.searchsorted(self.value, self.c[place[up]] - r[up] * (t[up] - b[up] + 1)).astype(_U)
                key[heavy[up]] = (np.minimum(place, _U((1 << TABLE_BITS) - 1)) << _U(64 - TABLE_BITS)) | (mix64(key[heavy[up]] + t[up].astype(_U)) & low)
            if len(full):
                out[full, k] = (mix64(np.minimum.reduceat(key, index[full])) & _U(0xFFFF)) | _U(1)
        return out

    def of_texts(self, texts: pa.Array) -> np.ndarray:
        raw, offsets = utf8(texts)
        terms, weights, index = distinct(*shingles(raw, offsets, ramp=True))
        return self.signatures(terms, weights, index)


_MULTIPLIER = _U(0xFF51AFD7ED558CCD)


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a == b).mean(-1)


def as_hex(signature: np.ndarray) -> list[str]:
    return [row.astype(">u2").tobytes().hex() for row in signature]


def fingerprint(docs: DataFrame, text: str = "text", name: str = "fingerprint", samples: int = 64) -> DataFrame:
    """``docs`` with the fingerprint of each whole text; a column of that name is replaced."""
    source = docs.drop(*[c for c in docs.columns if c.lower() == name.lower()])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = Sampler(samples)
        for batch in batches:
            column = batch.column(batch.schema.get_field_index(text))
            hexes = [h for at in range(0, len(column), 256) for h in as_hex(sampler.of_texts(column[at : at + 256]))]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hexes, pa.string())], names=[*batch.schema.names, name])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields)
    return source.mapInArrow(run, f"{fields}, `{name}` string")


def edited(text: str, following: str) -> str:
    """The last third of the code points replaced by as many (or all) from the start of the next text."""
    cut = len(text) // 3
    return text[: len(text) - cut] + following[:cut]


def _cut_points(ids: DataFrame, ranges: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lower ends of id ranges of about equal size, and the largest id of each filled range with that
    range's number, both ascending: at most 3 x ``ranges`` numbers."""
    steps = [k / ranges for k in range(1, ranges)]
    marks = ids.agg(F.percentile_approx("id", steps, min(20 * ranges, 1_000_000)).alias("m")).first()["m"] if steps else None
    cuts = np.unique(np.array([LOWEST, *(marks or [])], np.int64))
    rows = ids.select(_bucket(cuts)("id").alias("bucket"), "id").groupBy("bucket").agg(F.max("id").alias("top")).collect()
    found = sorted((r["bucket"], r["top"]) for r in rows)
    return cuts, np.array([t for _, t in found], np.int64), np.array([k for k, _ in found], np.int64)


def _bucket(cuts: np.ndarray):
    @F.pandas_udf("int")
    def bucket(ids: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(cuts, ids.to_numpy(np.int64), "right") - 1)

    return bucket


def _guest(tops: np.ndarray, numbers: np.ndarray):
    """The range whose last row comes just before this id, if a range begins with it; else -1."""

    @F.pandas_udf("int")
    def guest(ids: pd.Series) -> pd.Series:
        own = ids.to_numpy(np.int64)
        at = np.searchsorted(tops, own)
        at[at == len(tops)] = 0
        return pd.Series(np.where(tops[at] == own, numbers[(at + 1) % len(numbers)], -1))

    return guest


def fingerprint_with_neighbours(docs: DataFrame, samples: int = 64, ranges: int | None = None) -> DataFrame:
    """Fingerprints of all texts and of their edits, and how alike both and the next text are.

    The next document is that of the next smaller id (rows of one id by their
    text; a null id comes last); after the last comes the first.  Rows are dealt
    out by ranges of ids; the first row of a range also goes to the range before
    it, so that no window runs over the whole table.
    """
    spark = docs.sparkSession
    small_batches(spark)
    ranges = ranges or 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LOWEST)).alias("id"), F.col("doc_id").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    cuts, tops, numbers = _cut_points(rows.select("id"), ranges)
    if not len(tops):
        tops, numbers = np.array([LOWEST], np.int64), np.array([0], np.int64)
    own = rows.select(_bucket(cuts)("id").alias("bucket"), _guest(tops, numbers)("id").alias("guest"), "*")
    here = F.struct("bucket", F.lit(False).alias("extra"))
    there = F.struct(F.col("guest").alias("bucket"), F.lit(True).alias("extra"))
    dealt = own.select(F.explode(F.when(F.col("guest") >= 0, F.array(here, there)).otherwise(F.array(here))).alias("to"), "id", "doc_id", "text").select("to.*", "id", "doc_id", "text")
    dealt = dealt.repartition("bucket").sortWithinPartitions("bucket", "extra", F.col("id").desc(), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = Sampler(samples)
        block: list[tuple[int | None, str]] = []
        previous = None  # bucket of the block's rows; extra rows end a bucket

        def results(pairs: list[tuple[int | None, str]], last: str) -> pa.RecordBatch:
            texts = [t for _, t in pairs] + [last]
            changed = [edited(a, b) for a, b in zip(texts, texts[1:], strict=False)]
            sig = sampler.of_texts(pa.array(texts + changed, pa.string()))
            own, after, new = sig[: len(pairs)], sig[1 : len(texts)], sig[len(texts) :]
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([i for i, _ in pairs], pa.int64()), pa.array([len(t) for _, t in pairs], pa.int64()), pa.array([hashlib.sha256(t.encode()).hexdigest() for t in changed]),
                    pa.array(as_hex(own)), pa.array(as_hex(new)), pa.array(likeness(own, new)), pa.array(likeness(own, after)),
                ],
                names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
            )

        done, held = False, 0
        for batch in batches:
            columns = [batch.column(batch.schema.get_field_index(c)) for c in ("bucket", "extra", "doc_id", "text")]
            for b, extra, doc, text in zip(*[c.to_pylist() for c in columns[:3]], columns[3], strict=True):
                text = text.as_py()
                if b != previous:
                    if block:  # cannot be: each range gets the row after it
                        raise RuntimeError("a range of ids has no following row")
                    previous, done = b, False
                if done:
                    continue
                if block and (extra or held > 300_000):
                    yield results(block, text)
                    block, held = [], 0
                done = extra
                if not extra:
                    block.append((doc, text))
                    held += len(text)
        if block:
            raise RuntimeError("a range of ids has no following row")

    return dealt.select("bucket", "extra", "doc_id", "text").mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
