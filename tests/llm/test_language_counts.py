"""What was seen once is learned."""

import numpy as np
import pandas as pd
import pyarrow as pa

from uncertain_rank.llm import ppm_language
from uncertain_rank.llm.textbytes import utf8


def test_trees_hold_continuations_seen_once(spark):
    texts = {"a": ["abcdefg", "xyz abc"], "b": ["hello world"]}
    rows = [(i, t, lang) for i, (t, lang) in enumerate((t, lang) for lang, ts in texts.items() for t in ts)]
    parts = [pd.DataFrame({"lang": lang, "order": k, "code": codes.astype(np.int64), "n": n}) for lang, ts in texts.items() for k, (codes, n) in ppm_language.count_contexts(*utf8(pa.array(ts))).items()]
    learned = ppm_language.learn(spark.createDataFrame(rows, "doc_id long, text string, lang string"), "doc_id", "text", "lang")
    asked = utf8(pa.array(["abcd", "hello abc", "world xyz"]))
    assert np.allclose(learned.code_lengths(*asked), ppm_language.build_trees(pd.concat(parts)).code_lengths(*asked))
