"""The pipeline's rows against a plain version of its five stages."""

import hashlib
import math
from collections import Counter, defaultdict

import corpus_pipeline
from uncertain_rank.llm import registry


def plain(rows):
    import sentencepiece

    rows = [r for r in rows if any(map(str.isalpha, r.text or ""))]
    best = {}
    for r in rows:
        if r.text not in best or r.doc_id > best[r.text].doc_id:
            best[r.text] = r
    rows = list(best.values())
    sets = []
    for r in rows:
        w = [x for x in r.text.replace("\n", " ").replace("\t", " ").replace("\r", " ").replace("\v", " ").replace("\f", " ").split(" ") if x]
        sets.append({tuple(w[k : k + 5]) for k in range(max(len(w) - 4, 1))} if w else set())
    at = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            at[x].append(i)
    label = list(range(len(rows)))

    def find(i):
        while label[i] != i:
            i = label[i]
        return i

    for i, s in enumerate(sets):
        for j, n in Counter(j for x in s for j in at[x] if j < i).items():
            if 9 * n >= 4 * (len(s) + len(sets[j])):
                label[find(i)] = find(j)
    kept = {}
    for i, r in enumerate(rows):
        k = find(i)
        if k not in kept or r.doc_id < kept[k].doc_id:
            kept[k] = r
    rows = list(kept.values())
    chars = Counter()
    for r in rows:
        chars[r.source] += len(r.text)
    goal = {s: float(n) ** 0.7 for s, n in chars.items()}
    model = sentencepiece.SentencePieceProcessor(model_file=registry.tokenizer_model())
    out = []
    for r in rows:
        rate = round(sum(chars.values()) * goal[r.source] / sum(goal.values()) / chars[r.source], 9)
        u = int(hashlib.md5(f"7:{r.doc_id}".encode()).hexdigest()[:13], 16) / 16**13
        copies, p, f = 0, math.exp(-rate), math.exp(-rate)
        while f <= u:
            copies += 1
            p *= rate / copies
            f += p
        ids = model.encode(r.text)
        out += [(r.doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(model.decode(ids).encode()).hexdigest())] * copies
    return sorted(out)


def test_pipeline_equals_the_plain_version(spark, small):
    rows = spark.read.parquet(f"{small}/documents.parquet").collect()
    assert sorted(map(tuple, corpus_pipeline.run(spark, small).collect())) == plain(rows)


def test_stages_keep_the_columns_and_take_empty_tables(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, small)
        assert out.count() == 0
        if name != "sentencepiece":
            assert out.columns == docs.columns
            docs = out
