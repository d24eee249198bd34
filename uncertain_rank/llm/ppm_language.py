"""Language identification by prediction by partial matching.

One byte context tree per language gives each next byte a probability: a
context of the longest stored order codes the bytes seen after it and escapes,
with method C's probability, to the next shorter context for the others (bytes
that the longer context holds are excluded there); below order zero all bytes
are alike.  A text is in the language whose frozen tree codes it in the fewest
bits.  The first bytes of a text have the shorter contexts that there are.

Learning takes at most ``sample_rows`` labelled documents of each language, those
of the smallest hash of id and text, whole, and no further ones once they hold
``sample_bytes`` bytes; languages of no learned document are never predicted.  An
empty table gives an empty result, long texts are coded whole, rows that repeat get
equal answers, and other columns pass through.  Null texts and texts without a letter get ``und`` and score 0.  Equal
code lengths go to the language that comes first in order.  ``score`` is the
winner's share of the probability when each language's is the geometric mean
per ``SCORE_BYTES`` bytes, so that long texts do not all score 1.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import small_batches, small_or_plain
from uncertain_rank.llm.textbytes import pieces, utf8

UNKNOWN = "und"
SCORE_BYTES = 64


@dataclass
class LanguageTrees:
    """Frozen code lengths. ``rows`` finds a context that any language stores, ``local`` the longest part of it that one language stores, ``bits`` what each byte costs there."""

    languages: list[str]
    symbol: np.ndarray  # byte -> symbol
    rows: list[np.ndarray]  # for 0, 1, 2, 3 known bytes: context code -> row
    local: list[np.ndarray]  # by language: row -> own row
    bits: list[np.ndarray]  # by language: own row * symbols + symbol -> cost

    @property
    def symbols(self) -> int:
        return int(self.symbol.max()) + 1 if len(self.symbol) else 1

    def code_lengths(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Bits of each text in each language."""
        size = len(offsets) - 1
        out = np.zeros((size, len(self.languages)))
        if not len(raw):
            return out
        s, n = self.symbol[raw].astype(np.int64), self.symbols
        code = np.zeros(len(raw), np.int64)
        code[1:] = s[:-1]
        code[2:] += s[:-2] * n
        code[3:] += s[:-3] * (n * n)
        row = self.rows[3][code]
        for place in range(3):
            at = offsets[:-1] + place
            at = at[at < offsets[1:]]
            row[at] = self.rows[place][code[at] % n**place]
        full = np.flatnonzero(np.diff(offsets))
        for i, (local, bits) in enumerate(zip(self.local, self.bits, strict=True)):
            out[full, i] = np.add.reduceat(bits[local[row] * n + s], offsets[full], dtype=np.float64)
        return out


def count_contexts(raw: np.ndarray, offsets: np.ndarray) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By order 0 to 3: the runs of order + 1 bytes inside texts, as numbers, and how often each comes."""
    out, room = {}, np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(raw))
    code = raw.astype(np.uint32)
    for order in range(4):
        if order:
            code = (code[:-1] << np.uint32(8)) | raw[order:].astype(np.uint32)
        out[order] = np.unique(code[room[: len(code)] > order], return_counts=True)
    return out


def build_trees(counts: pd.DataFrame) -> LanguageTrees:
    """``counts``: lang, order, code, n. Memory goes with the contexts that each language stores, one language at a time."""
    if not len(counts):
        return LanguageTrees([], np.zeros(256, np.int64), [np.zeros(1, np.int32)] * 4, [], [])
    languages = sorted(counts["lang"].unique())
    seen = np.unique(counts.loc[counts["order"] == 0, "code"].to_numpy())
    symbol = np.zeros(256, np.int64)
    symbol[seen] = np.arange(1, len(seen) + 1)
    n = len(seen) + 1  # symbol 0: any byte that was never seen
    grams = np.zeros(len(counts), np.int64)
    code, order_of = counts["code"].to_numpy().astype(np.int64), counts["order"].to_numpy()
    for k in range(3, -1, -1):
        grams = np.where(order_of >= k, grams * n + symbol[(code >> (8 * k)) & 255], grams)
    rows, keys_of, total = [], [], 0
    for order in range(4):
        keys = np.unique(grams[order_of == order] // n)
        table = rows[-1][np.arange(n**order) % n ** (order - 1)] if order else np.zeros(1, np.int32)
        table[keys] = total + np.arange(len(keys))
        rows.append(table.astype(np.int32))
        keys_of.append(keys)
        total += len(keys)
    local, bits = [], []
    number = counts["n"].to_numpy()
    whose = np.searchsorted(languages, counts["lang"].to_numpy().astype(str))
    for language in range(len(languages)):
        mine = whose == language
        own_local, own_bits = _one_tree(order_of[mine], grams[mine], number[mine], n, rows, keys_of)
        local.append(own_local)
        bits.append(own_bits)
    return LanguageTrees(languages, symbol, rows, local, bits)


def _one_tree(order_of: np.ndarray, grams: np.ndarray, number: np.ndarray, n: int, rows: list[np.ndarray], keys_of: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(row of any language's context -> own row, costs) of one language."""
    below_of, below_keys = np.full((1, n), 1.0 / 256), np.zeros(1, np.int64)
    tables, local, total = [], np.zeros(0, np.int64), 0
    for order in range(4):
        here = order_of == order
        context, nxt = grams[here] // n, grams[here] % n
        keys, at = np.unique(context, return_inverse=True)
        tally = np.zeros((len(keys), n), np.float32)
        np.add.at(tally, (at, nxt), number[here])
        below = below_of[np.searchsorted(below_keys, keys % n ** max(order - 1, 0)) if order else np.zeros(len(keys), np.int64)]
        mass, kinds = tally.sum(1, keepdims=True), (tally > 0).sum(1, keepdims=True)
        left = np.where(tally > 0, 0, below)
        rest = left.sum(1, keepdims=True)
        escape = np.where(rest > 0, kinds / np.maximum(mass + kinds, 1), 0)
        own = tally / np.maximum(mass + kinds, 1) * np.where(rest > 0, 1, (mass + kinds) / np.maximum(mass, 1))
        told = own + escape * left / np.maximum(rest, 1e-300)
        tables.append(-np.log2(np.maximum(told, 1e-30)).astype(np.float32))
        wanted = keys_of[order]  # a context that only others store is the longest part of it that this one does
        spot = np.minimum(np.searchsorted(keys, wanted), max(len(keys) - 1, 0))
        has = keys[spot] == wanted if len(keys) else np.zeros(len(wanted), bool)
        shorter = local[rows[order - 1][wanted % n ** (order - 1)]] if order else np.zeros(len(wanted), np.int64)
        local = np.concatenate([local, np.where(has, total + spot, shorter)])
        total += len(keys)
        below_of, below_keys = told, keys
    return local.astype(np.int32), np.concatenate(tables).ravel()


def learn(labelled: DataFrame, doc_id: str, text: str, lang: str, sample_rows: int = 600, sample_bytes: int = 8_000_000, min_count: int = 1) -> LanguageTrees:
    """Trees from at most ``sample_rows`` whole documents of each language, as many as hold ``sample_bytes`` bytes (the first one in any case).

    Contexts of three bytes whose continuation came fewer than ``min_count``
    times are left to the escape.  What reaches the driver is bounded by the sample.
    """
    known = labelled.select(F.col(doc_id).alias("__id"), F.col(text).alias("__text"), F.col(lang).cast("string").alias("__lang")).where(F.col("__lang").isNotNull() & F.col("__text").isNotNull())
    # A hash bound that leaves about twice the sample comes first, so that what meets in a language's task does not grow with the table.
    sizes = small_or_plain(known.groupBy("__lang").agg(F.count(F.lit(1)).alias("__of")), 10_000)
    part = F.pmod(F.xxhash64("__id", "__text"), F.lit(1_000_000_007)) / F.lit(1_000_000_007.0)
    few = known.join(sizes, "__lang").where(part * F.col("__of") < 2 * sample_rows + 50).drop("__of")
    order = Window.partitionBy("__lang").orderBy(F.pmod(F.xxhash64("__id", "__text"), F.lit(1_000_000_007)), "__id", "__text")
    ranked = few.withColumn("__rank", F.row_number().over(order)).where(F.col("__rank") <= sample_rows)
    before = F.sum(F.octet_length("__text").cast("long")).over(order.rowsBetween(Window.unboundedPreceding, -1))
    sample = ranked.withColumn("__before", F.coalesce(before, F.lit(0))).where(F.col("__before") < sample_bytes).drop("__before")

    def tally(pdf: pd.DataFrame) -> pd.DataFrame:
        raw, offsets = utf8(pa.array(pdf["__text"], pa.string()))
        parts = []
        for k, (codes, n) in count_contexts(raw, offsets).items():
            keep = n >= (min_count if k == 3 else 1)
            parts.append(pd.DataFrame({"lang": pdf["__lang"].iloc[0], "order": k, "code": codes[keep].astype(np.int64), "n": n[keep]}))
        return pd.concat(parts)

    return build_trees(sample.groupBy("__lang").applyInPandas(tally, "lang string, order int, code long, n long").toPandas())


def decide(trees: LanguageTrees, texts: pa.Array) -> tuple[list[str], np.ndarray]:
    """The language and score of each text."""
    raw, offsets = utf8(texts)
    if not trees.languages:
        return [UNKNOWN] * len(texts), np.zeros(len(texts))
    cost = trees.code_lengths(raw, offsets)
    best = cost.argmin(1)
    gap = (cost - cost.min(1, keepdims=True)) / np.maximum(np.diff(offsets)[:, None] / SCORE_BYTES, 1)
    score = 1 / np.exp2(-np.minimum(gap, 500)).sum(1)
    letters = (((raw >= 65) & (raw <= 90)) | ((raw >= 97) & (raw <= 122))).astype(np.int64)
    has = np.diff(np.concatenate([[0], np.cumsum(letters)])[offsets]) > 0
    for i in np.flatnonzero(~has):
        has[i] = any(map(str.isalpha, texts[int(i)].as_py() or ""))
    return [trees.languages[b] if h else UNKNOWN for b, h in zip(best, has, strict=True)], np.where(has, score, 0.0)


def identify(docs: DataFrame, trees: LanguageTrees, text: str = "text", pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """``docs`` with the predicted language and its score; columns of those names are replaced."""
    source = docs.drop(*[c for c in docs.columns if c.lower() in (pred.lower(), score.lower())])
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(trees)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, text):
            found, scores = decide(shared.value, batch.column(batch.schema.get_field_index(text)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.string()), pa.array(scores)], names=[*batch.schema.names, pred, score])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields)
    return source.mapInArrow(run, f"{fields}, `{pred}` string, `{score}` double")


def held_out(doc_id: Column, folds: int = 4, fold: int = 2) -> Column:
    """True for documents that learning must not see; false where the id is null."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds == fold, F.lit(False))


def predict_languages(docs: DataFrame, sample_rows: int = 600) -> DataFrame:
    """doc_id, held_out, lang_pred, score; learns from the documents that are not held out."""
    trees = learn(docs.where(~held_out(F.col("doc_id"))), "doc_id", "text", "lang", sample_rows)
    return identify(docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text"), trees).select("doc_id", "held_out", "lang_pred", "score")
