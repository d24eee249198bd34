"""Sources far below their target share reach it."""

import numpy as np

from uncertain_rank.llm import source_mixing


def test_rates_have_no_cap_and_large_ones_are_poisson(spark):
    rows = spark.range(800).selectExpr("id as doc_id", "if(id < 400, 'ab', repeat('x', 4000)) as text", "if(id < 400, 'rare', 'large') as source")
    got = source_mixing.mix(rows, weights={"rare": 0.5, "large": 0.5}, shuffle=False).where("source = 'rare'").groupBy("doc_id").agg({"rate": "max", "copy_no": "count", "n_copies": "max"}).toPandas()
    copies = got["count(copy_no)"].to_numpy()
    assert len(got) == 400 and (got["max(rate)"] == 1000.5).all() and (copies == got["max(n_copies)"]).all()
    assert abs(copies.mean() - 1000.5) < 8 and 750 < np.var(copies) < 1250  # parts that moved together would have a variance of 3,000
