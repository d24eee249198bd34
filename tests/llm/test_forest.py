"""The sorted tries of the Jaccard join, and the shortening of its prefixes."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from uncertain_rank.llm import lsh_forest
from uncertain_rank.llm.textbytes import mix64


def test_ties_describe_every_node_of_the_tries(spark):
    random.seed(3)
    length, rows = 1 + 2 * 4, []
    for tree in range(3):
        for vertex in range(60):
            # few values, so that prefixes of all lengths are shared; one path in three is the same
            levels = [7] * 4 if vertex % 3 == 0 else [random.randrange(2) for _ in range(4)]
            rows.append((bytes([tree]) + b"".join(x.to_bytes(2, "little") for x in levels), vertex))
    placed = spark.createDataFrame(rows, "path binary, vertex long").repartition(7)
    ties = [tuple(r) for r in lsh_forest.trie_ties(placed, 1, length).select("a", "b", "depth").collect()]
    for depth in range(1, 5):
        want, got = list(range(60)), list(range(60))

        def root(of, v):
            while of[v] != v:
                v = of[v]
            return v

        first = {}
        for path, vertex in rows:
            other = first.setdefault(path[: 1 + 2 * depth], vertex)
            a, b = sorted((root(want, vertex), root(want, other)))
            want[b] = a
        for a, b, shared in ties:
            if shared >= depth:
                low, high = sorted((root(got, a), root(got, b)))
                got[high] = low
        assert [root(want, v) for v in range(60)] == [root(got, v) for v in range(60)]


def test_paths_agree_as_often_as_the_similarity_says():
    common = mix64(np.arange(1, 801, dtype=np.uint64))
    one, other = (np.concatenate([common, mix64(np.arange(a, a + 100, dtype=np.uint64))]) for a in (10_000, 20_000))
    paths = lsh_forest.trie_paths(np.concatenate([one, other]), np.array([0, 900, 1800]), 256, 4)
    agree = (paths[0] == paths[1]).reshape(256, -1)
    assert abs((agree[:, 1] & agree[:, 2]).mean() - 0.8) < 0.08
    assert abs(agree.all(1).mean() - 0.8**4) < 0.1


def near_copies(rng, n, words, changed):
    """n texts, and a copy of each with this many words replaced, far enough apart to break five shingles each."""
    out = []
    for _ in range(n):
        base = [f"w{rng.randrange(10**6)}" for _ in range(words)]
        copy = list(base)
        for c in range(changed):
            copy[5 + c * (words // (changed + 1))] = f"x{rng.randrange(10**6)}"
        out += [" ".join(base), " ".join(copy)]
    return out


def sets(text):
    words = text.split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


@pytest.mark.parametrize("changed", [1, 4])
def test_prefixes_shorten_until_no_link_is_missed(spark, changed):
    """Copies at 0.81 (four changed words of 200) need shorter prefixes than those at 0.95; none is lost."""
    texts = near_copies(random.Random(changed), 120, 200, changed) + ["", None, "one", "one  two three four five six " * 30_000]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("vertex", F.lit("clash")).withColumn("digest", F.lit(1))
    shingled = [sets(t or "") for t in texts]
    got = {r.doc_id: r for r in lsh_forest.join(docs).collect()}
    assert len(got) == len(texts)
    for i in range(0, 240, 2):
        a, b = shingled[i], shingled[i + 1]
        linked = len(a & b) * 5 >= 4 * len(a | b)
        assert linked and got[i + 1].class_id == i and got[i].n_links == got[i + 1].n_links == 1
    assert got[240].class_id == got[241].class_id == 240 and got[240].n_links == 1 and got[242].n_links == got[243].n_links == 0


def test_deeper_prefixes_suffice_for_closer_copies(spark, monkeypatch):
    depths, search = {}, lsh_forest.forest_links

    def watched(*args):
        links, depth = search(*args)
        depths[changed] = depth
        return links, depth

    monkeypatch.setattr(lsh_forest, "forest_links", watched)
    for changed in (1, 4):
        docs = spark.createDataFrame(list(enumerate(near_copies(random.Random(9), 150, 200, changed))), "doc_id long, text string")
        lsh_forest.join(docs, recall=0.9999).count()
    assert depths[1] > depths[4] >= lsh_forest.prefix_depth(40, 0.8, 0.9999)


def test_empty_table(spark):
    assert lsh_forest.join(spark.createDataFrame([], "doc_id long, text string")).count() == 0
