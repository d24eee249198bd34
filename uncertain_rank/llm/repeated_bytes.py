"""Removal of long repeated byte strings from a whole corpus by suffix sorting.

Every byte is removed that a string of ``window`` bytes covers which also starts
somewhere else in the corpus.  Only suffixes that can have an equal one are sorted:
each window is known by its anchor (a run of ``gram`` bytes chosen by its hash), and
equal windows have equal anchors at equal places.  So the windows of anchors that
come once are passed over.  The others are dealt out by the bytes that they share,
and what meets is put in order by deep-shallow sorting; equal windows are then
neighbours.

Windows are dealt out by the anchor's bytes alone, unless it comes more than ``fine``
times: each doubling beyond that halves the range of places that its windows may have
around the anchor, and so adds to the bytes that they must share, up to the whole
window.  How finely depends on the anchor's count only, so equal windows still meet,
and a group never holds more than some ten thousand different pieces of text.  Equal
pieces are combined before they are sent, and told apart by digest on the way back.

Texts are UTF-8 bytes; null counts as empty, and an empty table gives an empty
result; matches never cross texts.  Rows that repeat are texts of their own, and so
are rows of one id or none.  Long texts are worked through in overlapping slabs.
Columns other than the id and the text are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.anchors import find_anchors
from uncertain_rank.llm.scale import discard, materialise, small_batches
from uncertain_rank.llm.suffix_sort import repeated_windows
from uncertain_rank.llm.textbytes import mix64, pieces, prefix_hash, span_hash, utf8

NO_ID = -(1 << 63)
SEEN = 200_000  # digests a task remembers, so as not to send a piece twice
_U = np.uint64


def _slabs(raw: np.ndarray, offsets: np.ndarray, window: int, most: int) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(bytes, offsets, first byte): all of it, or overlapping parts of a single long text; each window is in one of them."""
    if len(raw) <= 2 * most or len(offsets) > 2:
        yield raw, offsets, 0
        return
    for first in range(0, len(raw) - window + 1, most):
        part = raw[first : first + most + window - 1]
        yield part, np.array([0, len(part)], np.int64), first


def _ranges(flags: np.ndarray, window: int) -> tuple[list[int], list[int]]:
    """Byte ranges that the windows at the flagged starts cover; touching runs of starts are one range."""
    at = np.flatnonzero(np.diff(np.concatenate([[False], flags, [False]]).astype(np.int8)))
    return at[::2].tolist(), (at[1::2] + window - 1).tolist()


def deal(place: np.ndarray, low: np.ndarray, high: np.ndarray, level: np.ndarray, sums: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, key, start, stop) of the pieces that the windows ``low`` to ``high`` of each anchor are dealt out in.

    At level n the distances between window and anchor are cut into 2**n ranges.  All
    windows of a range share the bytes between the last start and the first stop
    that they may have; their hash is the key.
    """
    span = window - gram + 1
    near, far = (place - high).astype(np.int64), (place - low).astype(np.int64)
    first, last = (near << level) // span, (far << level) // span
    count = last - first + 1
    row = np.repeat(np.arange(len(place)), count)
    part = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + first[row]
    n = level[row]
    a, b = -((-part * span) >> n), -((-(part + 1) * span) >> n) - 1
    x, y = np.maximum(a, near[row]), np.minimum(b, far[row])
    keep = x <= y
    row, part, n, a, b, x, y = (v[keep] for v in (row, part, n, a, b, x, y))
    shared = span_hash(sums, place[row] - a, place[row] + window - b)
    key = mix64(shared + part.astype(_U) * _U(0x9E3779B97F4A7C15) + n.astype(_U))
    return row, key, place[row] - y, place[row] - x + window


def repeated_ranges(docs: DataFrame, window: int = 200, gram: int = 64, fine: float = 4096, slab: int = 1 << 20) -> tuple[DataFrame, list[DataFrame]]:
    """``docs``: id, check, text (not null). id, check, cuts: lists of byte ranges to remove, which may overlap, in one or more rows a text.

    Also the written tables that the result reads, to be discarded after it.
    """

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text", slab):
            for raw, offsets, _ in _slabs(*utf8(batch.column(2)), window, slab):
                found = find_anchors(raw, offsets, window, gram)
                rows = pa.array(found.text)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(found.hash.view(np.int64))], names=["id", "check", "hash"])

    anchors = materialise(docs.mapInArrow(hashes, "id long, check long, hash long"), "anchors")
    level = F.greatest(F.lit(0), F.least(F.lit(8), F.ceil(F.log2(F.col("n") / fine)))).cast("byte")
    several = materialise(anchors.groupBy("hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("hash", level.alias("level")), "several")
    asked = materialise(anchors.join(several.hint("merge"), "hash").groupBy("id", "check").agg(F.collect_set(F.struct("hash", "level")).alias("asked")), "asked")
    discard(anchors, several)

    def cut_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}
        for batch in pieces(batches, "text", slab):
            wanted = batch.column(3)
            wanted = (wanted.combine_chunks() if isinstance(wanted, pa.ChunkedArray) else wanted).flatten()
            known, at = np.unique(wanted.field("hash").to_numpy(zero_copy_only=False), return_index=True)
            levels = wanted.field("level").to_numpy(zero_copy_only=False)[at].astype(np.int64)
            for raw, offsets, base in _slabs(*utf8(batch.column(2)), window, slab):
                found = find_anchors(raw, offsets, window, gram)
                value = found.hash.view(np.int64)
                spot = np.minimum(np.searchsorted(known, value), len(known) - 1)
                keep = known[spot] == value  # asked for by any text of the batch: more than needed does no harm
                place, text = found.place[keep], found.text[keep]
                row, key, start, stop = deal(place, found.low[keep], found.high[keep], levels[spot[keep]], prefix_hash(raw), window, gram)
                whole, text = raw.tobytes(), text[row]
                spans = [whole[a:b] for a, b in zip(start.tolist(), stop.tolist(), strict=True)]
                names = [hashlib.md5(s).digest() for s in spans]
                sent = []
                for name in names:
                    times = seen.get(name, 0)
                    sent.append(2 - times if times < 2 else 0)  # 2: with its bytes; 1: once more; 0: known to come twice
                    if times < 2:
                        seen[name] = times + 1
                if len(seen) > SEEN:
                    seen.clear()
                rows = pa.array(text)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).take(rows), batch.column(1).take(rows), pa.array((start - offsets[text] + base).astype(np.int64)), pa.array(names, pa.binary()), pa.array(key.view(np.int64)),
                        pa.array((place[row] - start).astype(np.int32)), pa.array(np.array(sent, np.int8)), pa.array([s if k == 2 else None for s, k in zip(spans, sent, strict=True)], pa.binary()),
                    ],
                    names=["id", "check", "at", "digest", "key", "ahead", "sent", "piece"],
                )

    given = docs.join(asked.hint("merge"), ["id", "check"]).select("id", "check", "text", "asked")
    found = materialise(given.mapInArrow(cut_out, "id long, check long, at long, digest binary, key long, ahead int, sent byte, piece binary"), "pieces")
    discard(asked)

    def sort_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []  # group, ahead, piece, count, digest
        size, key, groups = 0, None, 0
        here: dict[bytes, list] = {}

        def close() -> None:
            """The group's different pieces, each with its count; a piece alone in its group has only itself to equal."""
            nonlocal size, groups
            for digest, (ahead, piece, n) in here.items():
                if len(here) > 1 or n > 1:
                    held.append((groups, ahead, piece, n, digest))
                    size += len(piece)
            groups += 1
            here.clear()

        def finish() -> pa.RecordBatch:
            lengths = np.array([len(r[2]) for r in held], np.int64)
            bases = np.cumsum(lengths) - lengths
            counts = lengths - window + 1
            ends = np.cumsum(counts)
            row = np.repeat(np.arange(len(held)), counts)
            place = np.arange(ends[-1]) - np.repeat(ends - counts, counts)
            group, ahead, weight = (np.array([r[i] for r in held], np.int64) for i in (0, 1, 3))
            bucket = (group - group[0])[row] * (2 * window) + ahead[row] - place + window
            flags = repeated_windows(b"".join(r[2] for r in held), bases[row] + place, weight[row], bucket, window)
            parts = [_ranges(flags[e - c : e], window) for e, c in zip(ends.tolist(), counts.tolist(), strict=True)]
            told = [i for i, p in enumerate(parts) if p[0]]
            lists = [pa.array([parts[i][side] for i in told], pa.list_(pa.int32())) for side in (0, 1)]
            return pa.RecordBatch.from_arrays([pa.array([held[i][4] for i in told], pa.binary()), *lists], names=["digest", "lows", "highs"])

        for batch in batches:
            for value, ahead, digest, piece in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if value != key:
                    close()
                    key = value
                    if size > 1_000_000:
                        yield finish()
                        held, size = [], 0
                mine = here.setdefault(digest, [ahead, piece, 0])
                mine[1] = mine[1] or piece
                mine[2] += 1
        close()
        if held:
            yield finish()

    sendable = found.where("sent > 0").select("key", "ahead", "digest", "piece")
    told = materialise(sendable.repartition("key").sortWithinPartitions("key").mapInArrow(sort_groups, "digest binary, lows array<int>, highs array<int>"), "told")
    shifted = F.zip_with("lows", "highs", lambda a, b: F.struct((a + F.col("at")).alias("low"), (b + F.col("at")).alias("high")))
    cuts = found.select("id", "check", "at", "digest").join(told.hint("merge"), "digest").select("id", "check", shifted.alias("cuts"))
    return cuts, [found, told]


def merged(lows: np.ndarray, highs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ranges that overlap or touch, as one."""
    by = np.argsort(lows, kind="stable")
    lows, reach = lows[by], np.maximum.accumulate(highs[by])
    new = np.concatenate([[True], lows[1:] > reach[:-1]])
    return lows[new], reach[np.concatenate([new[1:], [True]])]


def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = 200, gram: int = 64, fine: float = 4096, slab: int = 1 << 20) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept_bytes (what is left), one row per document."""
    small_batches(docs.sparkSession)
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(F.coalesce(F.col(doc_id).cast("long"), F.lit(NO_ID)).alias("id"), F.xxhash64(body).alias("check"), body.alias("text"), F.col(doc_id).cast("long").alias("doc_id"))
    cuts, scratch = repeated_ranges(rows.select("id", "check", "text"), window, gram, fine, slab)
    per_doc = materialise(cuts.groupBy("id", "check").agg(F.flatten(F.collect_list("cuts")).alias("cuts")), "cuts")
    discard(*scratch)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text"):
            raw, offsets = utf8(batch.column(1))
            listed = batch.column(2)
            out: list[tuple] = []
            for i in range(batch.num_rows):
                own, gone = raw[offsets[i] : offsets[i + 1]], listed[i].values
                if gone is None or not len(gone):
                    left, lost, spans = own.tobytes(), 0, 0
                else:
                    low, high = merged(*(gone.field(f).to_numpy(zero_copy_only=False) for f in ("low", "high")))
                    edges = zip([0, *high.tolist()], [*low.tolist(), len(own)], strict=True)
                    left, lost, spans = b"".join(own[a:b].tobytes() for a, b in edges), int((high - low).sum()), len(low)
                out.append((len(own), lost, spans, hashlib.sha256(left).hexdigest(), left))
            columns = list(zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, pa.int64()) for c in columns[:3]], pa.array(columns[3]), pa.array(columns[4], pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept_bytes"])

    joined = rows.join(per_doc.hint("merge"), ["id", "check"], "left").select("doc_id", "text", "cuts")
    return joined.mapInArrow(cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_bytes binary")
