"""URL filter: rules, and a ratio of two character language models for the rest.

Accepted and rejected URLs (those that a rule allows or blocks) each train a
smoothed Markov model of variable order: the probability of a character after its
context of up to ``order`` characters is mixed with that after the next shorter
one, each weighted by how many different characters follow the context
(Witten-Bell), down to a uniform alphabet.  A URL's evidence is the mean over its characters
of log2 P(accepted) - log2 P(rejected).  The threshold is calibrated on labelled
URLs that the models did not see (one hash class in ``folds``): the cut, on a grid,
with the least sum of both error rates; the middle of the best grid cells.

Everything is a DataFrame plan.  Counts are combined before they are shuffled and
models hold one row per different run of characters, so no hot host or common URL
meets in one task.

Null URLs count as empty: no host, no path, evidence 0.  If either class has no
URL the evidence is 0 everywhere and what no rule judges is allowed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from uncertain_rank.llm.scale import materialise, small_or_plain

ALPHABET = 256
GRID = 64  # grid cells per bit of evidence
START = "\u0002"


@dataclass(frozen=True)
class Rule:
    text: str
    allow: bool

    @property
    def host(self) -> str:
        return self.text.split("/", 1)[0]

    @property
    def path(self) -> str:
        return self.text[len(self.host) :]


#: The rules of the query.
RULES = (Rule("net/", False), Rule("example.net/en/", True), Rule("example.com/de/", False), Rule("org/fr/", True))


def host_of(url: Column) -> Column:
    host = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_for(host: Column, path: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """The longest rule that fits, or null."""
    ordered = sorted(rules, key=lambda r: (-len(r.text), r.text))
    fits = [F.when(((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path), F.lit(r.text)) for r in ordered]
    return F.coalesce(*fits) if fits else F.lit(None).cast("string")


def _runs(text: Column, order: int) -> Column:
    """Each character behind its context: all runs of order + 1 characters of the padded text."""
    padded = F.concat(F.lit(START * order), text)
    return F.transform(F.sequence(F.lit(1), F.length(text)), lambda i: F.substring(padded, i, F.lit(order + 1)))


def _distribution(counts: DataFrame, order: int) -> DataFrame:
    """run, llr: log2 ratio of both models' probabilities of each run's last character; ``counts``: run, good, bad."""
    level = counts
    tables: list[DataFrame] = []
    for k in range(order, -1, -1):
        context = F.substring("run", F.lit(1), F.lit(k))
        tables.append(level)
        if k:
            level = level.groupBy(F.expr("substring(run, 2)").alias("run")).agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"))
    uniform = F.lit(1.0 / ALPHABET)
    out = None
    for k, table in enumerate(reversed(tables)):
        context = F.substring("run", F.lit(1), F.lit(k)) if k else F.lit("")
        totals = table.groupBy(context.alias("context")).agg(*[f(c).alias(a) for c in ("good", "bad") for f, a in ((F.sum, f"{c}_all"), (lambda x: F.count_if(F.col(x) > 0), f"{c}_kinds"))])
        joined = table.withColumn("context", context).join(totals, "context")
        if out is None:
            joined = joined.withColumn("good_p", uniform).withColumn("bad_p", uniform)
        else:
            joined = joined.withColumn("shorter", F.expr("substring(run, 2)")).join(out.withColumnRenamed("run", "shorter"), "shorter")
        mixed = [F.when(F.col(f"{c}_all") > 0, (F.col(c) + F.col(f"{c}_kinds") * F.col(f"{c}_p")) / (F.col(f"{c}_all") + F.col(f"{c}_kinds"))).otherwise(F.col(f"{c}_p")).alias(f"{c}_p") for c in ("good", "bad")]
        out = joined.select("run", *mixed)
    return out.select("run", (F.log2("good_p") - F.log2("bad_p")).alias("llr"))


def judge(pages: DataFrame, url: str = "url", rules: tuple[Rule, ...] = RULES, order: int = 4, folds: int = 5) -> DataFrame:
    """``pages`` with host, path, rule, evidence (bits a character) and verdict; columns of those names are replaced.

    Each row is told apart by its place in the written copy of the URLs, so that
    repeated rows are judged alone.
    """
    added = ("host", "path", "rule", "evidence", "verdict")
    own = pages.drop(*[c for c in pages.columns if c.lower() in added and c.lower() != url.lower()])
    text = F.coalesce(F.col(url), F.lit(""))
    host, path = host_of(F.col(url)), path_of(F.col(url))
    rule = rule_for(host, path, rules)
    allowed = [r.text for r in rules if r.allow]
    good = rule.isin(allowed) if allowed else F.lit(False)
    label = F.when(rule.isNull(), None).when(good, 1).otherwise(0)
    # Equal URLs get equal verdicts, so models, evidence and calibration run over different URLs with their numbers.
    urls = materialise(pages.groupBy(text.alias("text")).agg(F.count(F.lit(1)).alias("times"), F.first(label).alias("label")), "urls")
    learns = F.pmod(F.conv(F.substring(F.md5(F.col("text").cast("binary")), 1, 6), 16, 10).cast("int"), F.lit(folds)) != 0
    dealt = urls.repartition(int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")), "text")  # a few bytes that make many rows
    runs = dealt.select("text", "times", "label", learns.alias("learns"), F.explode(_runs(F.col("text"), order)).alias("run"))
    seen = [F.sum(F.when((F.col("label") == v) & F.col("learns"), F.col("times")).otherwise(0)).alias(a) for v, a in ((1, "good"), (0, "bad"))]
    counts = materialise(runs.groupBy("run").agg(*seen), "runs")
    totals = counts.agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")).first()
    if not totals["good"] or not totals["bad"]:
        scored = urls.withColumn("evidence", F.lit(0.0))
        cut = 0.0
    else:
        ratio = small_or_plain(materialise(_distribution(counts, order), "ratio"), 400_000)
        sums = runs.join(ratio, "run").groupBy("text", "times", "label", "learns").agg(F.round(F.avg("llr"), 6).alias("evidence"))
        scored = materialise(sums, "evidence")
        cut = calibrated_cut(scored.where(~F.col("learns") & F.col("label").isNotNull()))
    evidence = scored.select("text", "evidence")
    judged = own.withColumn("__text", text).join(evidence.withColumnRenamed("text", "__text"), "__text", "left").drop("__text")
    out = judged.withColumn("evidence", F.coalesce("evidence", F.lit(0.0))).withColumn("host", host).withColumn("path", path).withColumn("rule", rule)
    by_model = F.when(F.col("evidence") >= cut, "allow").otherwise("block")
    return out.withColumn("verdict", F.when(F.col("rule").isNull(), by_model).when(F.col("rule").isin(allowed) if allowed else F.lit(False), "allow").otherwise("block"))


def calibrated_cut(held: DataFrame) -> float:
    """The grid value (middle of the best run) with the least sum of error rates; at most a grid's rows reach the driver."""
    cell = F.greatest(F.lit(-32 * GRID), F.least(F.lit(32 * GRID), F.floor(F.col("evidence") * GRID)))
    rows = held.groupBy(cell.alias("cell")).agg(F.sum(F.when(F.col("label") == 1, F.col("times")).otherwise(0)).alias("good"), F.sum(F.when(F.col("label") == 0, F.col("times")).otherwise(0)).alias("bad")).orderBy("cell").collect()
    goods, bads = sum(r["good"] for r in rows), sum(r["bad"] for r in rows)
    if not goods or not bads:
        return 0.0
    tally = {r["cell"]: r for r in rows}
    best, at, below, above = 3.0, [], 0, bads
    for cell in range(rows[0]["cell"], rows[-1]["cell"] + 2):  # rows below the cell are blocked
        wrong = below / goods + above / bads
        if wrong < best - 1e-12:
            best, at = wrong, []
        if wrong < best + 1e-12:
            at.append(cell)
        if cell in tally:
            below += tally[cell]["good"]
            above -= tally[cell]["bad"]
    return (at[0] + at[-1]) / 2 / GRID


def sql(rules: tuple[Rule, ...] = RULES, order: int = 4, folds: int = 5) -> str:
    """The same over the table pages: page_id, host, path, rule, verdict, evidence."""
    ordered = sorted(rules, key=lambda r: (-len(r.text), r.text))
    fits = " ".join(f"WHEN (host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}') THEN '{r.text}'" for r in ordered)
    allowed = ", ".join(f"'{r.text}'" for r in rules if r.allow)
    pick = "".join(chr(c) for c in range(65, 91))
    levels = [f"t{order} AS (SELECT run, sum(times) FILTER (WHERE label = 1 AND learns) AS g, sum(times) FILTER (WHERE label = 0 AND learns) AS b FROM runs GROUP BY run), "
              f"n{order} AS (SELECT run, coalesce(g, 0) AS good, coalesce(b, 0) AS bad FROM t{order})"]
    levels += [f"n{k} AS (SELECT substr(run, 2) AS run, sum(good) AS good, sum(bad) AS bad FROM n{k + 1} GROUP BY 1)" for k in range(order - 1, -1, -1)]
    models = []
    for k in range(order + 1):
        totals = f"(SELECT substr(run, 1, {k}) AS context, sum(good) AS ga, sum(bad) AS ba, count(*) FILTER (WHERE good > 0) AS gk, count(*) FILTER (WHERE bad > 0) AS bk FROM n{k} GROUP BY 1)"
        shorter = f"JOIN p{k - 1} s ON s.run = substr(n.run, 2)" if k else f"CROSS JOIN (SELECT 1.0::DOUBLE / {ALPHABET} AS gp, 1.0::DOUBLE / {ALPHABET} AS bp) s"
        models.append(
            f"p{k} AS (SELECT n.run, CASE WHEN ga > 0 THEN (good + gk * s.gp) / (ga + gk) ELSE s.gp END AS gp, CASE WHEN ba > 0 THEN (bad + bk * s.bp) / (ba + bk) ELSE s.bp END AS bp "
            f"FROM n{k} n JOIN {totals} t ON t.context = substr(n.run, 1, {k}) {shorter})"
        )
    return f"""
WITH h AS (SELECT page_id, coalesce(url, '') AS text, translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), ''), '{pick}', '{pick.lower()}') AS host,
             coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
r AS (SELECT *, CASE {fits} END AS rule FROM h),
urls AS (SELECT text, count(*) AS times, any_value(CASE WHEN rule IS NULL THEN NULL WHEN rule IN ({allowed}) THEN 1 ELSE 0 END) AS label,
           ('0x' || substr(md5(text), 1, 6))::BIGINT % {folds} <> 0 AS learns FROM r GROUP BY text),
runs AS (SELECT text, times, label, learns, substr(repeat(chr(2), {order}) || text, i, {order + 1}) AS run FROM urls, range(1, length(text) + 1) u(i)),
{', '.join(levels)},
{', '.join(models)},
e AS (SELECT text, times, label, learns, round(avg(log2(gp) - log2(bp)), 6) AS evidence FROM runs JOIN p{order} USING (run) GROUP BY ALL),
held AS (SELECT greatest(-{32 * GRID}, least({32 * GRID}, floor(evidence * {GRID}))) AS cell, times, label FROM e WHERE NOT learns AND label IS NOT NULL),
tot AS (SELECT sum(times) FILTER (WHERE label = 1) AS goods, sum(times) FILTER (WHERE label = 0) AS bads FROM held),
cells AS (SELECT c.cell, (coalesce(sum(times) FILTER (WHERE label = 1 AND h.cell < c.cell), 0) / any_value(goods) + coalesce(sum(times) FILTER (WHERE label = 0 AND h.cell >= c.cell), 0) / any_value(bads)) AS wrong
          FROM (SELECT unnest(range((SELECT min(cell)::BIGINT FROM held), (SELECT max(cell)::BIGINT + 2 FROM held))) AS cell) c CROSS JOIN held h CROSS JOIN tot GROUP BY c.cell),
best AS (SELECT (min(cell) + max(cell)) / 2.0::DOUBLE / {GRID} AS cut FROM cells WHERE wrong < (SELECT min(wrong) FROM cells) + 1e-12)
SELECT page_id, host, path, rule, CASE WHEN rule IN ({allowed}) THEN 'allow' WHEN rule IS NOT NULL THEN 'block' WHEN coalesce(evidence, 0) >= (SELECT cut FROM best) THEN 'allow' ELSE 'block' END AS verdict,
       coalesce(evidence, 0) AS evidence
FROM r LEFT JOIN e USING (text)
"""
