"""Each operator against a brute-force version on a small fixture with nulls, empties, ties and repeated rows."""

import hashlib
import random
from collections import Counter, defaultdict
from itertools import pairwise

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest

from uncertain_rank.llm import exact_dedup, lsh_forest, ppm_language, prefix_bpe, registry, repeated_bytes, reply_trees, site_quality, source_mixing, url_markov, weighted_fingerprint
from uncertain_rank.llm.components import connected

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, score string, rate string"


def corpus():
    rng = random.Random(3)
    words = {"en": "the of and to in is that it was for on are with his they".split(), "de": "der die und in den von zu das mit sich des auf für ist im".split()}
    say = lambda lang, n: " ".join(rng.choice(words[lang]) + str(rng.randint(0, 9)) * (rng.random() < 0.3) for _ in range(n))
    shared = say("en", 70)
    rows = []
    for i in range(60):
        lang = "en" if i % 3 else "de"
        rows.append((i, say(lang, rng.randint(1, 150)), lang, f"s{i % 4}"))
    rows += [(60 + i, say("en", 20) + " " + shared + " " + say("en", 20), "en", "s0") for i in range(5)]
    base = say("en", 120).split()
    for i in range(6):
        near = list(base)
        near[10 * i] = f"edit{i}"
        rows.append((70 + i, " ".join(near), "en", "s0"))
    rows += [(80 + i, rows[3][1], "en", None) for i in range(4)]
    rows += [(90, None, None, "s1"), (91, "", "en", "s1"), (92, " \n ", None, "s2"), (93, "日本語 \U0001f600 ñ", None, "s2"), (94, "x" * 5000, "en", "s3"), (95, "12 34 !!", "en", "s3"), (None, "no id here at all", "en", "s0")]
    rows += [rows[7], rows[7]]
    return [(*r, len(r[1] or ""), "clash", "clash", "clash") for r in rows]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def sha(x):
    return hashlib.sha256(x.encode() if isinstance(x, str) else x).hexdigest()


def test_exact_dedup(docs, empty):
    groups = defaultdict(list)
    for r in corpus():
        groups[r[1] or ""].append(r[0])
    want = sorted((str(r[0]), max((i for i in groups[r[1] or ""] if i is not None), default=None), len(groups[r[1] or ""]), sha(r[1] or "")) for r in corpus())
    got = exact_dedup.group_copies(docs)
    assert sorted((str(r.doc_id), r.keep_id, r.group_size, r.text_sha256) for r in got.collect()) == want
    assert all(r.kept == (r.doc_id == r.keep_id) for r in got.collect())
    assert exact_dedup.group_copies(empty).count() == 0 and exact_dedup.keep_one(empty).count() == 0
    left = exact_dedup.keep_one(docs).collect()
    assert len(left) == len(groups) and {r.text or "" for r in left} == set(groups)


def test_exact_dedup_compares_texts_when_digests_clash(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup.F, "unhex", lambda c: exact_dedup.F.lit(b"same"))
    rows = spark.createDataFrame([(1, "a"), (2, "b"), (3, "a"), (4, None)], "doc_id long, text string")
    assert sorted((r.doc_id, r.keep_id, r.group_size) for r in exact_dedup.group_copies(rows).collect()) == [(1, 3, 2), (2, 2, 1), (3, 3, 2), (4, 4, 1)]


def test_repeated_bytes(docs, empty):
    for fine, slab in ((4096, 1 << 20), (1, 1000), (0.01, 300)):  # windows dealt out by their anchors, by some more bytes, by all of them
        count = Counter()
        for r in corpus():
            b = (r[1] or "").encode()
            count.update(b[s : s + 200] for s in range(len(b) - 199))
        want = []
        for r in corpus():
            b = (r[1] or "").encode()
            gone = bytearray(len(b))
            for s in range(len(b) - 199):
                if count[b[s : s + 200]] > 1:
                    gone[s : s + 200] = b"\1" * 200
            spans = sum(a < b for a, b in pairwise([0, *gone]))
            want.append((str(r[0]), len(b), sum(gone), spans, sha(bytes(x for x, g in zip(b, gone) if not g))))
        got = repeated_bytes.remove_repeats(docs, fine=fine, slab=slab).collect()
        assert sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == sorted(want)
        assert sum(w[2] for w in want) > 1000
    assert repeated_bytes.remove_repeats(empty).count() == 0


def shingle_sets():
    out = []
    for r in corpus():
        w = (r[1] or "").split()
        out.append({tuple(w[k : k + 5]) for k in range(max(len(w) - 4, 1))} if w else set())
    return out


@pytest.mark.parametrize("block", [512, 3])
def test_jaccard_join(docs, empty, block):
    sets, rows = shingle_sets(), corpus()
    linked = lambda i, j: rows[i][1] == rows[j][1] or (sets[i] and sets[j] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]))
    same = lambda i, j: (rows[i][1] or "") == (rows[j][1] or "")
    n = len(rows)
    links = [[j for j in range(n) if j != i and (same(i, j) or linked(i, j))] for i in range(n)]
    label = list(range(n))
    for _ in range(n):
        label = [min([label[i], *(label[j] for j in links[i])]) for i in range(n)]
    ids = defaultdict(list)
    for i in range(n):
        ids[label[i]].append(rows[i][0])
    want = sorted((str(rows[i][0]), min((x for x in ids[label[i]] if x is not None), default=None), len(links[i])) for i in range(n))
    got = lsh_forest.join(docs, block=block).collect()
    assert sorted((str(r.doc_id), r.class_id, r.n_links) for r in got) == want
    assert lsh_forest.join(empty).count() == 0
    if block == 512:
        left = lsh_forest.keep_one(exact_dedup.keep_one(docs)).collect()
        assert len(left) == len(set(label))


def test_forest_depth_is_shortened_to_the_recall():
    assert lsh_forest.prefix_depth(40, 0.8, 0.99999) == 6
    assert lsh_forest.prefix_depth(10, 0.8, 0.99) == 4


def test_components(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (102, 101), (200, 300)]
    got = dict(connected(spark.createDataFrame(edges, "a long, b long")).collect())
    assert got == {**dict.fromkeys(range(41), 0), **dict.fromkeys((100, 101, 102), 100), 200: 200, 300: 200}
    assert connected(spark.createDataFrame([], "a long, b long")).count() == 0


def test_fingerprints(docs, empty):
    for ranges in (1, 3, 40):
        rows = sorted(((r[0] if r[0] is not None else -(2**63), r[1] or "") for r in corpus()), key=lambda r: (-r[0], r[1]))
        want = []
        for i, (doc, text) in enumerate(rows):
            after = rows[(i + 1) % len(rows)][1]
            want.append((doc, len(text), sha(weighted_fingerprint.edited(text, after))))
        got = weighted_fingerprint.fingerprint_with_neighbours(docs, ranges=ranges).collect()
        assert sorted((r.doc_id if r.doc_id is not None else -(2**63), r.n_chars, r.edited_sha256) for r in got) == sorted(want)
    by = {r.doc_id: r for r in got}
    assert by[80].fingerprint == by[81].fingerprint and by[80].near_next <= 1
    assert np.mean([r.near_edited for r in got if r.n_chars > 300]) > 0.35 and np.mean([r.near_next for r in got if r.n_chars > 300 and r.doc_id not in range(60, 90)]) < 0.1
    assert weighted_fingerprint.fingerprint_with_neighbours(empty).count() == 0


def test_collision_rate_is_generalised_jaccard():
    rng = np.random.default_rng(1)
    terms = np.sort(rng.integers(0, 1 << 62, 60).astype(np.uint64))
    a, b = rng.integers(1, 9, 60), rng.integers(1, 9, 60)
    sampler = weighted_fingerprint.Sampler(3000)
    sig = sampler.signatures(np.concatenate([terms, terms[:40]]), np.concatenate([a, b[:40]]), np.array([0, 60, 100]))
    b = np.where(np.arange(60) < 40, b, 0)
    want = np.minimum(a, b).sum() / np.maximum(a, b).sum()
    assert abs(weighted_fingerprint.likeness(sig[0], sig[1]) - want) < 4 * np.sqrt(want * (1 - want) / 3000)


def test_language(docs, empty):
    got = {(r.doc_id, r.lang_pred): r for r in ppm_language.predict_languages(docs).collect()}
    by = {k[0]: r for k, r in got.items()}
    assert all(by[i].lang_pred == "und" and by[i].score == 0 for i in (90, 91, 92, 95))
    long = [r for r in corpus() if r[0] is not None and r[0] < 60 and len(r[1]) > 60]
    assert np.mean([by[r[0]].lang_pred == r[2] for r in long]) > 0.95
    assert ppm_language.predict_languages(empty).count() == 0


def test_code_lengths_match_a_direct_model():
    texts, other = ["abab abba", "banana"], ["xyz xyx", ""]
    frames = []
    for lang, learned in (("a", texts), ("b", other)):
        raw, offsets = ppm_language.utf8(pa.array(learned))
        for k, (codes, n) in ppm_language.count_contexts(raw, offsets).items():
            frames += [(lang, k, int(c), int(x)) for c, x in zip(codes, n)]
    import pandas as pd

    trees = ppm_language.build_trees(pd.DataFrame(frames, columns=["lang", "order", "code", "n"]))

    def probability(learned, context, byte):
        if context is None:
            return 1 / 256
        seen = Counter(t[i + len(context)] for t in map(str.encode, learned) for i in range(len(t) - len(context)) if t[i : i + len(context)] == context)
        shorter = context[1:] if context else None
        if not seen:
            return probability(learned, shorter, byte)
        symbols = sorted({b for ts in (texts, other) for t in ts for b in t.encode()})
        if byte in seen:
            return seen[byte] / (sum(seen.values()) + len(seen))
        rest = sum(probability(learned, shorter, b) for b in [*symbols, None] if b not in seen)
        return len(seen) / (sum(seen.values()) + len(seen)) * probability(learned, shorter, byte) / rest

    for text in ("abxa", "banana xyz", "zq"):
        raw, offsets = ppm_language.utf8(pa.array([text]))
        cost = trees.code_lengths(raw, offsets)[0]
        for j, learned in enumerate((texts, other)):
            bits = 0.0
            for i, byte in enumerate(text.encode()):
                known = byte if any(byte in t.encode() for ts in (texts, other) for t in ts) else None
                bits -= np.log2(probability(learned, text.encode()[max(0, i - 3) : i], known))
            assert abs(cost[j] - bits) < 1e-3, (text, j)


def test_tokenisation_equals_the_library(docs, empty):
    import sentencepiece

    path = registry.tokenizer_model()
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    want = []
    for r in corpus():
        ids = library.encode(r[1] or "", num_threads=1)
        want.append((str(r[0]), len(ids), sha(",".join(map(str, ids))), sha(library.decode(ids))))
    assert sorted((str(r.doc_id), *r[1:]) for r in prefix_bpe.token_digests(docs, path).collect()) == sorted(want)
    assert prefix_bpe.token_digests(empty, path).count() == 0
    full = prefix_bpe.tokenize(docs, path).where("doc_id = 93").first()
    assert full.token_ids == library.encode("日本語 \U0001f600 ñ") and full.decoded_text == "日本語 \U0001f600 ñ"


def test_tokenizer_on_made_up_strings():
    import sentencepiece

    path = registry.tokenizer_model()
    library, own = sentencepiece.SentencePieceProcessor(model_file=path), prefix_bpe.PrefixTokenizer(prefix_bpe.load_vocabulary(path))
    rng, pool = random.Random(5), [p.replace("▁", " ") for p in own.ids]
    for _ in range(3000):
        text = rng.choice(["", " " * rng.randint(0, 20)]) + "".join(rng.choice(pool) for _ in range(rng.randint(0, 8))) + rng.choice(["", "\n", "▁", "\x00", "\U0001f600", "aaaa" * rng.randint(1, 9)])
        ids = library.encode(text)
        assert own.encode(text) == ids and own.decode(ids) == library.decode(ids)
        assert own.summary(text) == (len(ids), ",".join(map(str, ids)), library.decode(ids))


def test_mixing(docs, empty):
    got = source_mixing.mix(docs, weights={"s0": 3.0, "s1": 1.0, None: 1.0}).collect()
    assert {r.source for r in got} <= {"s0", "s1", None}
    copies = Counter((r.doc_id, r.text) for r in got)
    given = Counter((r[0], r[1]) for r in corpus())
    assert all(n == given[k] * next(r.n_copies for r in got if (r.doc_id, r.text) == k) for k, n in copies.items())
    assert len({r.shuffle_key for r in got}) == len({(r.doc_id, r.copy_no) for r in got})
    assert source_mixing.mix(empty).count() == 0


def test_poisson_counts_have_the_right_mean(spark):
    rows = spark.range(20000).selectExpr("id as doc_id", "'ab' as text", "if(id % 4 = 0, 'x', 'y') as source")
    by = {r.source: r.n for r in source_mixing.mix(rows, weights={"x": 3, "y": 1}).groupBy("source").count().withColumnRenamed("count", "n").collect()}
    assert abs(by["x"] - 15000) < 500 and abs(by["y"] - 5000) < 300


def test_site_quality(spark, docs, empty):
    rows = [(i, ("word " * 20) if i % 5 else "###*** $$$ %%% " * 10, f"h{i % 7}" if i < 190 else None) for i in range(200)] + [(None, None, None)]
    table = spark.createDataFrame(rows, "doc_id long, text string, host string")
    labels = spark.createDataFrame([(i, int(i % 5 > 0)) for i in range(0, 200, 2)] + [(None, 1), (3, None)], "doc_id long, quality int")
    got = {r.doc_id: r for r in site_quality.judge(table, labels, table["host"], table["host"]).collect()}
    assert len(got) == 201 and all(got[i].kept == (i % 5 > 0) for i in range(200))
    none = site_quality.judge(empty, labels, empty["source"], empty["lang"])
    assert none.count() == 0
    assert all(r.kept for r in site_quality.judge(docs, labels.limit(0), docs["source"], docs["lang"]).collect())


def test_sparse_sites_shrink_toward_the_global_share(spark):
    rows = [(i, "x", "big") for i in range(100)] + [(200, "x", "tiny")]
    table = spark.createDataFrame(rows, "doc_id long, text string, host string")
    labels = spark.createDataFrame([(i, int(i % 2)) for i in range(100)] + [(200, 0)], "doc_id long, quality int")
    got = {r.host: r for r in site_quality.judge(table, labels, table["host"], table["host"]).collect()}
    assert abs(got["tiny"].path_share - 0.5) < 0.05


def test_url_rules_and_model(spark):
    urls = ["http://a.NET/x", "https://b.example.net/en/1?q#f", "http://example.com/de/", "http://w.org/fr/2", "http://w.org", "//no", None, "", "ftp://org/fr/", "http://xnet/", "x://y.net?z", "http://a.example.com/de"]
    table = spark.createDataFrame(list(enumerate(urls)) + [(99, "http://a.NET/x")], "page_id long, url string").selectExpr("*", "'c' as host", "'c' as verdict")
    got = {r.page_id: r for r in url_markov.judge(table).collect()}
    assert len(got) == 13
    assert [got[i].rule for i in range(12)] == ["net/", "example.net/en/", "example.com/de/", "org/fr/", None, None, None, None, "org/fr/", None, None, None]
    assert (got[0].host, got[0].path, got[1].path, got[5].host, got[10].host) == ("a.net", "/x", "/en/1", "", "y.net")
    assert got[1].verdict == "allow" and got[2].verdict == "block" and got[8].verdict == "allow"
    assert url_markov.judge(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_url_model_tells_classes_apart(spark):
    rng = random.Random(2)
    good = [f"http://news{rng.randint(0, 99)}.w.org/fr/{rng.choice(['story', 'report', 'essay'])}-{i}" for i in range(150)]
    bad = [f"http://win{rng.randint(0, 99)}.spam.net/{rng.choice(['cash', 'prize', 'bet'])}/{i}" for i in range(150)]
    test = ["http://news7.w.org/story-5", "http://win7.spam.com/cash/5"]
    got = {r.url: r.verdict for r in url_markov.judge(spark.createDataFrame([(i, u) for i, u in enumerate(good + bad + test)], "page_id long, url string")).collect()}
    assert got[test[0]] == "allow" and got[test[1]] == "block"


def test_conversations(spark):
    rows = [(1, 0, "user", "hi <turn x> \\ </turn>\n"), (1, 1, "assistant", "a\\"), (1, 2, "assistant", "> b"), (2, 5, None, None), (2, 6, "assistant", ""), (3, 0, "a<>\\", "日"), (3, 0, "assistant", "tie"), (None, 0, "user", "x")]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in reply_trees.conversation_digests(table).collect()}
    for conv in (1, 2, 3, None):
        own = sorted((t, r or "", x or "") for c, t, r, x in rows if c == conv)
        assert got[conv].n_turns == len(own) and got[conv].turns_sha256 == sha("".join(f"{r}\n{x}\n" for _, r, x in own))
        loss = "".join(x for _, r, x in own if r == "assistant")
        assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(loss), sha(loss))
    assert reply_trees.conversation_digests(table.limit(0)).count() == 0


def test_reply_tree_branches(spark):
    nodes = [(1, 1, None, "user", "root", 0.0), (1, 2, 1, "assistant", "weak", 1.0), (1, 3, 1, "assistant", "strong", 2.0), (1, 4, 3, "user", "more", 0.5), (1, 5, 2, "user", "deep", 0.1), (1, 6, 5, "assistant", "deeper", 0.1), (2, 9, 8, "user", "orphan", 0.0), (3, 1, 2, "u", "loop", 0.0), (3, 2, 1, "u", "loop", 0.0)]
    table = spark.createDataFrame(nodes, "tree long, node long, parent long, role string, text string, score double")
    got = reply_trees.read_back(reply_trees.format_conversations(table, branches=2)).collect()
    paths = {(r.tree, r.branch_rank): [t.text for t in r.turns] for r in got}
    assert paths == {(1, 1): ["root", "strong", "more"], (1, 2): ["root", "weak", "deep", "deeper"], (2, 1): ["orphan"]}
    assert {(r.tree, r.branch_rank): r.loss_text for r in got} == {(1, 1): "strong", (1, 2): "weakdeeper", (2, 1): ""}


def test_long_roles_and_texts_are_formatted_and_read_back(spark):
    role, text = "a>\\" * 4000, "word <x> \\ " * 100_000
    rows = spark.createDataFrame([(1, 0, "user", "hi"), (1, 1, role, text), (1, 2, "assistant", text)], "conv_id long, turn long, role string, text string")
    got = reply_trees.conversation_digests(rows).first()
    assert got.n_turns == 3 and got.turns_sha256 == sha(f"user\nhi\n{role}\n{text}\nassistant\n{text}\n".encode())
    assert (got.loss_chars, got.loss_sha256) == (len(text), sha(text.encode()))


def test_repeated_messages_count_once(spark):
    one = [("t", 1, None, "user", "q", 0.0), ("t", 2, 1, "assistant", "a", 1.0)]
    rows = spark.createDataFrame([*one, *one, ("t", 2, 1, "assistant", "b", 9.0)], "tree string, node long, parent long, role string, text string, score double")
    got = reply_trees.format_conversations(rows).collect()
    assert [r.formatted for r in got] == ["<turn user>q</turn>\n<turn assistant>a</turn>\n"]


def test_fifty_languages_take_little_memory():
    import tracemalloc

    rng = np.random.default_rng(1)
    frames = []
    tracemalloc.start()
    for i in range(50):
        letters = rng.permutation(np.frombuffer(b"abcdefghijklmnopqrstuvwxyz ", np.uint8))
        texts = ["".join(map(chr, letters[np.minimum(rng.geometric(0.15, 300), 27) - 1])) for _ in range(60)]
        raw, offsets = ppm_language.utf8(pa.array(texts))
        frames += [pd.DataFrame({"lang": f"l{i:02d}", "order": k, "code": codes.astype(np.int64), "n": n}) for k, (codes, n) in ppm_language.count_contexts(raw, offsets).items()]
    trees = ppm_language.build_trees(pd.concat(frames))
    assert tracemalloc.get_traced_memory()[1] < 500e6
    tracemalloc.stop()
    assert trees.code_lengths(raw, offsets).argmin(1).tolist() == [49] * 60


def test_site_shares_equal_direct_sums(spark):
    rng = random.Random(5)
    rows = [(i, "good words here " * (1 + i % 3) if i % 4 else "$$$ ### " * 9, f"h{rng.randint(0, 5)}", f"p{rng.randint(0, 2)}") for i in range(150)]
    labels = [(i, int(i % 4 > 0 and i % 10 > 0)) for i in range(0, 150, 2)]
    table = spark.createDataFrame(rows, "doc_id long, text string, host string, path string")
    got = {r.doc_id: r for r in site_quality.judge(table, spark.createDataFrame(labels, "doc_id long, quality int"), table["host"], table["path"]).collect()}
    known = dict(labels)
    v = {i: known.get(i, got[i].doc_probability) for i in got}
    total = sum(v.values())
    prior = (total + 0.5) / (len(v) + 1)

    def strength(groups, mean):
        n = sum(c for _, c, _ in groups)
        spread, chance, full = (sum(f(g, c, mean(m)) for g, c, m in groups) for f in (lambda g, c, m: c * (g / c - m) ** 2, lambda g, c, m: m * (1 - m), lambda g, c, m: c * m * (1 - m)))
        return min(max(full / n / max((spread - chance) / n, 1e-6) - 1, 1.0), 1e6)

    sums = lambda keys: {k: (sum(v[r[0]] for r in rows if keys(r) == k), sum(keys(r) == k for r in rows)) for k in {keys(r) for r in rows}}
    hosts, paths = sums(lambda r: r[2]), sums(lambda r: (r[2], r[3]))
    a = strength([(g, c, None) for g, c in hosts.values()], lambda m: prior)
    b = strength([(g, c, (hosts[k[0]][0] + a * prior) / (hosts[k[0]][1] + a)) for k, (g, c) in paths.items()], lambda m: m)
    for i, _, host, path in rows:
        host_share = (hosts[host][0] - v[i] + a * prior) / (hosts[host][1] - 1 + a)
        path_share = (paths[host, path][0] - v[i] + b * host_share) / (paths[host, path][1] - 1 + b)
        assert abs(got[i].host_share - host_share) < 1e-6 and abs(got[i].path_share - path_share) < 1e-6
