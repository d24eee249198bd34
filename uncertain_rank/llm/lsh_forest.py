"""Jaccard join of word shingles through a MinHash LSH forest, verified exactly.

Each of ``trees`` tries holds every different text under a path of min-hashes (16
bits each).  A trie is its paths in sorted order: they are dealt by range, sorted,
and each is compared with the one before it: the prefix they share is the smallest
node that holds both, and the path is tied to that node's first one, with the
prefix's length as the *depth* of the tie.  So ties of a depth and beyond join
exactly what that depth's nodes hold, and as near stars, which close in few rounds.
No node is ever gathered; one of a third of all texts is spread over many tasks.

Candidates are first the texts tied at the longest prefixes, ``deepest``.  They are
verified, and the similarities of the links found tell how many more links these
prefixes must have missed: a link of similarity s shares a prefix of d min-hashes in
some of t tries with probability p = 1 - (1 - s^d)^t, so each one found stands for
(1 - p) / p that were not; one further link at the threshold is always assumed.
While that is more than 1 - ``recall`` of the linked texts, prefixes are shortened in
all tries to the length at which the links found so far would make it less, which
adds ties; groups that grew are verified anew, and the estimate is made again.  At
``shallowest`` even links at the threshold are found with the target probability.

Ties are closed to groups, and each group's texts are compared by counting common
shingles (as 64-bit hashes of their words), in blocks of at most ``block`` texts
against each other: no task sees a whole large group, no pair is emitted, every
pair of a group is counted.

Equal texts are one vertex, and count as links of each other.  Texts without a word
link only to equal texts.  Null counts as empty.  ``class_id`` is the least doc_id
among all documents that links connect.  A null doc_id is an id like others, after
all of them where a least one is sought; rows that repeat are equal texts; other
columns are not read by ``join`` and pass through ``keep_one`` (names beginning with
two underscores are its own); an empty table gives an empty result; a long text is
read whole, in a batch of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.components import connected
from uncertain_rank.llm.scale import discard, materialise, small_batches
from uncertain_rank.llm.textbytes import distinct, mix64, pieces, shingles, utf8

_U = np.uint64


def prefix_depth(trees: int, similarity: float, recall: float, deepest: int = 16) -> int:
    """The longest prefix that still finds a pair of this similarity with this probability."""
    for depth in range(deepest, 0, -1):
        if 1 - (1 - similarity**depth) ** trees >= recall:
            return depth
    raise ValueError("more trees are needed for this recall")


def trie_paths(values: np.ndarray, index: np.ndarray, trees: int, depth: int, seed: int = 99_991) -> np.ndarray:
    """For each text with shingles, its path in each trie as bytes: the trie's number, then two bytes for each min-hash."""
    multipliers = np.random.default_rng(seed).integers(1, 1 << 63, (trees, depth), np.uint64) * _U(2) + _U(1)
    full = np.flatnonzero(np.diff(index))
    starts = index[full]
    out = np.zeros((len(full), trees, 1 + 2 * depth), np.uint8)
    if len(full):
        for t in range(trees):
            out[:, t, 0] = t
            for level, multiplier in enumerate(multipliers[t]):
                least = mix64(np.minimum.reduceat(values * multiplier, starts))
                out[:, t, 1 + 2 * level] = least & _U(255)
                out[:, t, 2 + 2 * level] = (least >> _U(8)) & _U(255)
    return out


def neighbours(shallowest: int, width: int):
    """Of sorted paths of ``width`` bytes: ties (a, b, depth) of each path with the first one of the smallest node that it shares with the path before it, and the first and last path of the task (b is null)."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["a", "b", "depth", "path"]

        def end(path: np.ndarray, vertex: int) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([vertex], pa.int64()), pa.array([None], pa.int64()), pa.array([None], pa.int32()), pa.array([path.tobytes()], pa.binary())], names=names)

        path, vertex = None, 0
        first: dict[int, int] = {}  # of the node of each depth that the last path is in
        for batch in batches:
            if not batch.num_rows:
                continue
            column = batch.column(0)
            paths = np.frombuffer(column.buffers()[2], np.uint8)[width * column.offset :][: width * len(column)].reshape(-1, width)
            vertices = batch.column(1).to_numpy()
            if path is None:
                yield end(paths[0], int(vertices[0]))
                path = ~paths[0]  # agrees with no path
            same = paths == np.concatenate([path[None], paths[:-1]])
            depth = (np.where(same.all(1), width, np.argmin(same, 1)) - 1) // 2
            other = vertices.copy()
            for d in range(shallowest, (width - 1) // 2 + 1):
                opened = np.maximum.accumulate(np.where(depth < d, np.arange(len(depth)), -1))
                opener = np.where(opened >= 0, vertices[opened], first.get(d, 0))
                other = np.where(depth == d, opener, other)
                first[d] = int(opener[-1])
            at = np.flatnonzero(depth >= shallowest)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.minimum(vertices, other)[at]), pa.array(np.maximum(vertices, other)[at]), pa.array(depth[at].astype(np.int32)), pa.nulls(len(at), pa.binary())], names=names
            )
            path, vertex = paths[-1].copy(), int(vertices[-1])
        if path is not None:
            yield end(path, vertex)

    return compare


def trie_ties(placed: DataFrame, shallowest: int, width: int) -> DataFrame:
    """a, b, depth: ties of the sorted tries ``placed`` (path, vertex), with the longest prefix that they share in any."""
    shape, compare = "a long, b long, depth int, path binary", neighbours(shallowest, width)
    forest = materialise(placed.repartitionByRange("path", "vertex").sortWithinPartitions("path", "vertex").mapInArrow(compare, shape), "forest")
    # Two rows a task: neighbours among them join what the tasks hold.
    ends = forest.where("b is null").select("path", F.col("a").alias("vertex")).distinct()
    seams = ends.repartition(1).sortWithinPartitions("path", "vertex").mapInArrow(compare, shape)
    ties = forest.unionByName(seams).where("b is not null and a <> b")
    return materialise(ties.groupBy("a", "b").agg(F.max("depth").alias("depth")), "ties")


def missed_links(similarity: np.ndarray, trees: int, depth: int) -> np.ndarray:
    """How many links of these similarities prefixes of this depth miss for each one that they find."""
    unseen = (1 - np.asarray(similarity, float) ** depth) ** trees
    return unseen / (1 - unseen)


def count_links(shingle_sets: list[np.ndarray], weights: np.ndarray, side: np.ndarray, numerator: int, denominator: int, trees: int = 0, depths: tuple[int, ...] = ()) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Linked documents, linked texts, the first text of the linked group, and half the missed links at each of ``depths``, for each text; pairs across sides only, if there are two."""
    n = len(shingle_sets)
    sizes = np.array([len(s) for s in shingle_sets], np.int64)
    values = np.concatenate(shingle_sets) if n else np.zeros(0, _U)
    row = np.repeat(np.arange(n), sizes)
    order = np.argsort(values, kind="stable")
    v, r = values[order], row[order]
    new = np.concatenate([[True], v[1:] != v[:-1]]) if len(v) else np.zeros(0, bool)
    column = np.cumsum(new) - 1
    shared = np.bincount(column)[column] > 1 if len(v) else np.zeros(0, bool)
    r, column = r[shared], column[shared]
    if len(column):
        column = np.cumsum(np.concatenate([[0], column[1:] != column[:-1]]))
    common = np.zeros((n, n), np.float32)
    step = max(256, (1 << 22) // max(n, 1))
    for start in range(0, int(column[-1]) + 1 if len(column) else 0, step):
        a, b = np.searchsorted(column, [start, start + step])
        table = np.zeros((n, int(column[b - 1]) - start + 1), np.float32)
        table[r[a:b], column[a:b] - start] = 1
        common += table @ table.T
    # common / union >= numerator / denominator, in whole numbers
    linked = (common.astype(np.int64) * (numerator + denominator) >= numerator * (sizes[:, None] + sizes[None, :])) & (sizes[:, None] > 0) & (sizes[None, :] > 0)
    np.fill_diagonal(linked, False)
    if side.any() and not side.all():
        linked &= side[:, None] != side[None, :]
    root = np.arange(n)
    waiting = np.ones(n, bool)
    for i in range(n):
        if waiting[i]:
            reach = np.zeros(n, bool)
            reach[i] = True
            edge = reach.copy()
            while edge.any():
                grown = linked[edge].any(0) & ~reach
                reach |= grown
                edge = grown
            root[reach] = i
            waiting &= ~reach
    i, j = np.nonzero(linked)
    alike = common[i, j] / (sizes[i] + sizes[j] - common[i, j])
    missed = np.zeros((n, len(depths)))
    for d, depth in enumerate(depths):
        missed[:, d] = np.bincount(i, missed_links(alike, trees, depth) / 2, n)
    return linked @ weights, linked.sum(1), root, missed


def verify(rows: DataFrame, groups: DataFrame, texts: DataFrame, similarity: tuple[int, int], width: int, block: int, trees: int, depths: tuple[int, ...]) -> DataFrame:
    """component, size, vertex, root, docs, texts, missed: exact links within ``groups`` (vertex, component, size), one row for each text and block it has links in."""
    wanted = materialise(groups.join(texts.select("vertex", "digest", "text_id", "copies").hint("merge"), "vertex"), "wanted")
    asked = wanted.select("vertex", "component", "size", "copies", F.col("text_id").alias("id"), F.col("digest").alias("body"))
    bodies = rows.join(asked.hint("merge"), (F.col("digest") == F.col("body")) & F.col("doc_id").eqNullSafe(F.col("id")))

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text"):
            values, _, index = distinct(*shingles(*utf8(batch.column(4)), width=width))
            body = [values[index[i] : index[i + 1]].tobytes() for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(body, pa.binary())], names=["vertex", "component", "size", "copies", "shingles"])

    sized = bodies.select("vertex", "component", "size", "copies", "text").mapInArrow(sets, "vertex long, component long, size long, copies long, shingles binary")
    blocks = F.ceil(F.col("size") / block).cast("int")
    own = F.pmod(F.xxhash64("vertex"), blocks).cast("int")
    meets = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.struct(F.least(F.col("own"), j).alias("low"), F.greatest(F.col("own"), j).alias("high")))
    dealt = sized.withColumn("blocks", blocks).withColumn("own", own).select("vertex", "component", "size", "copies", "shingles", "own", F.explode(meets).alias("pair")).select("vertex", "component", "size", "copies", "shingles", "own", "pair.low", "pair.high")
    dealt = dealt.repartition("component", "low", "high").sortWithinPartitions("component", "low", "high", "vertex")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, size, held = None, 0, {}
        done: list[tuple[np.ndarray, ...]] = []

        def finish() -> None:
            vertices = np.array(list(held), np.int64)
            copies = np.array([h[0] for h in held.values()], np.int64)
            side = np.array([h[1] == key[1] for h in held.values()]) if key[1] != key[2] else np.zeros(len(held), bool)
            docs_linked, texts_linked, root, missed = count_links([h[2] for h in held.values()], copies, side, *similarity, trees, depths)
            at = np.flatnonzero(texts_linked)
            same = np.ones(len(at), np.int64)
            done.append((key[0] * same, size * same, vertices[at], vertices[root[at]], docs_linked[at], texts_linked[at], missed[at]))

        def told() -> pa.RecordBatch:
            *whole, missed = (np.concatenate(x) for x in zip(*done, strict=True))
            ends = np.arange(0, missed.size + 1, len(depths), dtype=np.int32)
            columns = [pa.array(x.astype(np.int64)) for x in whole] + [pa.ListArray.from_arrays(pa.array(ends), pa.array(missed.ravel()))]
            return pa.RecordBatch.from_arrays(columns, names=["component", "size", "vertex", "root", "docs", "texts", "missed"])

        for batch in batches:
            columns = [c.to_pylist() for c in batch.columns]
            for vertex, component, total, copies, body, own, low, high in zip(*columns, strict=True):
                if key != (component, low, high):
                    if len(held) > 1:
                        finish()
                    key, size, held = (component, low, high), total, {}
                held[vertex] = (copies, own, np.frombuffer(body, _U))
            if len(done) > 1000:
                yield told()
                done.clear()
        if len(held) > 1:
            finish()
        if done:
            yield told()

    links = materialise(dealt.mapInArrow(compare, "component long, size long, vertex long, root long, docs long, texts long, missed array<double>"), "links")
    discard(wanted)
    return links


def forest_links(rows: DataFrame, texts: DataFrame, trees: int, recall: float, first_recall: float, similarity: tuple[int, int], width: int, block: int) -> tuple[DataFrame, int]:
    """The links of ``verify`` found with the longest prefixes that reach ``recall``, and the prefixes' length."""
    threshold = similarity[0] / similarity[1]
    deepest, shallowest = prefix_depth(trees, threshold, first_recall), prefix_depth(trees, threshold, recall)
    depths = tuple(range(deepest, shallowest - 1, -1))
    length = 1 + 2 * deepest
    path = F.expr(f"substring(paths, tree * {length} + 1, {length})")
    placed = texts.where("paths is not null").select("vertex", "paths", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")).select(path.alias("path"), "vertex")
    ties = trie_ties(placed, shallowest, length)

    groups = links = sizes = None
    level, before = 0, deepest + 1
    while True:
        depth = depths[level]
        new = ties.where((F.col("depth") >= depth) & (F.col("depth") < before))
        edges = new.select("a", "b")
        if groups is not None:
            edges = edges.unionByName(groups.where("vertex <> component").select(F.col("vertex").alias("a"), F.col("component").alias("b")))
        if groups is None or not new.isEmpty():
            members = connected(edges)
            grown = materialise(members.groupBy("component").agg(F.count(F.lit(1)).alias("size")), "sizes")
            groups = materialise(members.join(grown.hint("merge"), "component"), "groups")
            if sizes is None:
                links = verify(rows, groups, texts, similarity, width, block, trees, depths)
            else:  # groups only grow: one of the same name and size is the same
                changed = groups.join(sizes.hint("merge"), ["component", "size"], "left_anti")
                kept = links.join(grown.hint("merge"), ["component", "size"], "left_semi")
                links = materialise(kept.unionByName(verify(rows, changed, texts, similarity, width, block, trees, depths)), "links")
            sizes = grown
        linked, *missed = links.agg(F.count_distinct("vertex"), *[F.coalesce(F.sum(F.col("missed")[i]), F.lit(0.0)).alias(f"missed_{i}") for i in range(len(depths))]).first()
        enough = [i for i, d in enumerate(depths) if missed[i] + missed_links(threshold, trees, d) <= (1 - recall) * linked]
        wanted = min([*enough, len(depths) - 1])
        if wanted <= level:
            break
        level, before = wanted, depth
    return links, depth


def join(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", trees: int = 40, recall: float = 0.99999, first_recall: float = 0.99, similarity: tuple[int, int] = (4, 5), width: int = 5, block: int = 512) -> DataFrame:
    """doc_id, class_id, n_links (documents), n_text_links (different texts), text_id (least doc_id of equal texts), text_md5 and class_md5 (of the class's first text): one row per document.

    ``first_recall`` sets the prefixes that the search begins with: those that find a link at the threshold with this probability.
    """
    if trees > 256:
        raise ValueError("a trie's number is one byte: at most 256 trees")
    small_batches(docs.sparkSession)
    deepest = prefix_depth(trees, similarity[0] / similarity[1], first_recall)
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.unhex(F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary"))).alias("digest"), F.col(text).alias("text"))

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "text", 1 << 18):
            values, index = shingles(*utf8(batch.column(2)), width=width)
            told = iter(trie_paths(values, index, trees, deepest))
            paths = [next(told).tobytes() if has else None for has in np.diff(index) > 0]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(paths, pa.binary())], names=["doc_id", "digest", "paths"])

    sketched = materialise(rows.mapInArrow(sketch, "doc_id long, digest binary, paths binary"), "sketch")
    texts = materialise(
        sketched.groupBy("digest").agg(F.min("doc_id").alias("text_id"), F.count(F.lit(1)).alias("copies"), F.first("paths").alias("paths")).select(F.monotonically_increasing_id().alias("vertex"), "*"), "texts"
    )
    found, _ = forest_links(rows, texts, trees, recall, first_recall, similarity, width, block)
    links = found.groupBy("vertex").agg(F.sum("docs").alias("docs"), F.sum("texts").alias("texts"))
    classes = connected(found.where("vertex <> root").select(F.col("vertex").alias("a"), F.col("root").alias("b")))
    told = texts.select("vertex", "digest", "text_id", "copies").join(links, "vertex", "left").join(classes, "vertex", "left").withColumn("component", F.coalesce("component", "vertex"))
    told = materialise(told, "told")
    first = F.min_by("digest", F.struct(F.col("text_id").isNull().alias("none"), "text_id", "digest"))
    least = told.groupBy("component").agg(F.min("text_id").alias("class_id"), F.lower(F.hex(first)).alias("class_md5"))
    whole = materialise(
        told.join(materialise(least, "least").hint("merge"), "component").select("digest", "text_id", "class_id", "class_md5", (F.col("copies") - 1 + F.coalesce("docs", F.lit(0))).alias("n_links"), F.coalesce("texts", F.lit(0)).cast("long").alias("n_text_links")), "classes"
    )
    return sketched.select("doc_id", "digest").join(whole.hint("merge"), "digest").select("doc_id", "class_id", "n_links", "n_text_links", "text_id", F.lower(F.hex("digest")).alias("text_md5"), "class_md5")


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of one text of each class: that of the least doc_id (nulls last, then by digest)."""
    kept = materialise(join(docs, doc_id, text, **options).where("text_md5 = class_md5").select(F.col("text_md5").alias("__md5"), F.col("doc_id").alias("__id")).distinct(), "survivors")
    digest = F.md5(F.coalesce(F.col(text), F.lit("")).cast("binary"))
    return docs.join(kept, (digest == F.col("__md5")) & F.col(doc_id).cast("long").eqNullSafe(F.col("__id")), "left_semi")
