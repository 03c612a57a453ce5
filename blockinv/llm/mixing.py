"""Mixing by iterative proportional fitting; DataFrame functions only.

Documents are summed into cells (source, language, topic) before anything is shuffled. The cells'
token weights are raked in turn to three sets of marginals, each the token share to the power
``TEMPER`` of that attribute, for ``ROUNDS`` rounds. The ratio of raked to own weight, times a factor
found by fixed-point steps so that the expected tokens are ``BUDGET`` of all (probabilities end at
1), is the keep probability of each document of the cell. A document is kept if a uniform number
made from the MD5 of its doc_id lies below, so the choice is repeatable and needs no state.

The topic is a form read off the text: legal notice, table, shouted, long or short prose.

Defined results: null source or language is a category of its own ("?"); null or empty text has one
token (no division by zero) and the topic short; repeated rows share their fate as the choice
depends on doc_id; null doc_id counts as the text "?"; empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from blockinv.llm import common

AXES = ("source", "lang", "topic")
TEMPER = {"source": 0.5, "lang": 0.7, "topic": 0.7}
ROUNDS = 8
BUDGET = 0.9
STEPS = 8


def topic(text: Column) -> Column:
    """Topic of a text."""
    legal = text.contains("All rights reserved") | text.contains("Licensed under") | text.contains("License")
    return (
        F.when(text.isNull(), "short")
        .when(legal, "legal")
        .when(text.contains(" | "), "table")
        .when((F.upper(text) == text) & (F.lower(text) != text), "shouted")
        .when(F.length(text) >= 2000, "long")
        .otherwise("short")
    )


def n_tokens(text: Column) -> Column:
    """Words between ASCII white space, at least 1."""
    return F.greatest(F.lit(1), F.coalesce(F.regexp_count(text, F.lit("[^ \\t\\n\\x0B\\f\\r]+")), F.lit(0))).cast("long")


def attributes(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(
        F.col("doc_id").cast("long"),
        F.coalesce(F.col("source").cast("string"), F.lit("?")).alias("source"),
        F.coalesce(F.col("lang").cast("string"), F.lit("?")).alias("lang"),
        topic(text).alias("topic"),
        n_tokens(text).alias("n_tokens"),
    )


def raked(cells: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """``cells`` (axes, w double) with the raked weight in column r; totals are kept."""
    whole = Window.partitionBy(F.lit(0))
    for axis in AXES:
        share = cells.groupBy(axis).agg(F.pow(F.sum("w"), F.lit(TEMPER[axis])).alias("s"))
        share = share.select(axis, (F.col("s") / F.sum("s").over(whole)).alias(f"t_{axis}"))
        cells = cells.join(share, axis)
    total = float(cells.agg(F.sum("w")).first()[0] or 0.0)
    cells = cells.withColumn("r", F.col("w"))
    for _ in range(rounds):
        for axis in AXES:
            now = F.sum("r").over(Window.partitionBy(axis))
            cells = cells.withColumn("r", F.col("r") * F.col(f"t_{axis}") * F.lit(total) / now)
    return cells


def calibrated(cells: DataFrame, budget: float = BUDGET, steps: int = STEPS) -> DataFrame:
    """Adds p, the keep probability: ratio times a common factor, at most 1."""
    factor = budget
    for _ in range(steps):
        kept = cells.agg(F.sum(F.col("w") * F.least(F.lit(1.0), F.col("r") / F.col("w") * factor)) / F.sum("w")).first()[0]
        factor *= budget / kept if kept else 1.0
    return cells.withColumn("p", F.least(F.lit(1.0), F.col("r") / F.col("w") * F.lit(factor)))


def uniform(doc_id: Column) -> Column:
    """A repeatable number in [0, 1) from the first 32 bits of the MD5 of the id."""
    text = F.coalesce(doc_id.cast("string"), F.lit("?"))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def probabilities(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """(axes, p) per cell."""
    cells = attributes(docs).groupBy(*AXES).agg(F.sum("n_tokens").cast("double").alias("w"))
    # as files, so that their size is known and Spark may broadcast the cells by its own threshold
    fitted = common.stash(spark, raked(common.stash(spark, cells, "cells")), "raked-cells")
    return calibrated(fitted).select(*AXES, (F.col("r") / F.col("w")).alias("ratio"), "p")


def mixed(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """One row per document: attributes, ratio, keep_prob and whether the document is kept."""
    rows = attributes(docs).join(probabilities(spark, docs), list(AXES))
    return rows.select("doc_id", *AXES, "n_tokens", F.round("ratio", 6).alias("ratio"), F.round("p", 6).alias("keep_prob"), (uniform(F.col("doc_id")) < F.col("p")).alias("kept"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the sample keeps; all columns."""
    p = probabilities(spark, docs)
    text = F.col("text").cast("string")
    key = {
        "source": F.coalesce(F.col("source").cast("string"), F.lit("?")),
        "lang": F.coalesce(F.col("lang").cast("string"), F.lit("?")),
        "topic": topic(text),
    }
    own = {a: common.fresh(f"_{a}", docs.columns) for a in (*AXES, "p")}
    keyed = docs.select("*", *(key[a].alias(own[a]) for a in AXES))
    p = p.select(*(F.col(a).alias(own[a]) for a in AXES), F.col("p").alias(own["p"]))
    return keyed.join(p, [own[a] for a in AXES]).where(uniform(F.col("doc_id")) < F.col(own["p"])).select(docs.columns)


def op6_ipf_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed(spark, common.table(spark, sf_dir, "documents"))


def _sql() -> str:
    words = "len(regexp_extract_all(text, '[^ \\t\\n\\x0B\\f\\r]+'))"
    out = [
        f"""a AS (SELECT doc_id, coalesce(source, '?') AS source, coalesce(lang, '?') AS lang,
  CASE WHEN text IS NULL THEN 'short'
       WHEN contains(text, 'All rights reserved') OR contains(text, 'Licensed under') OR contains(text, 'License') THEN 'legal'
       WHEN contains(text, ' | ') THEN 'table'
       WHEN upper(text) = text AND lower(text) <> text THEN 'shouted'
       WHEN length(text) >= 2000 THEN 'long' ELSE 'short' END AS topic,
  greatest(1, coalesce({words}, 0)) AS n_tokens FROM documents)""",
        "c AS (SELECT source, lang, topic, CAST(sum(n_tokens) AS DOUBLE) AS w FROM a GROUP BY ALL)",
    ]
    for axis in AXES:
        out.append(f"s_{axis} AS (SELECT {axis}, pow(sum(w), {TEMPER[axis]}) AS s FROM c GROUP BY 1)")
        out.append(f"t_{axis} AS (SELECT {axis}, s / sum(s) OVER () AS t_{axis} FROM s_{axis})")
    out.append("r0 AS (SELECT c.*, t_source, t_lang, t_topic, w AS r, sum(w) OVER () AS total FROM c JOIN t_source USING (source) JOIN t_lang USING (lang) JOIN t_topic USING (topic))")
    n = 0
    for _ in range(ROUNDS):
        for axis in AXES:
            out.append(f"r{n + 1} AS (SELECT * REPLACE (r * t_{axis} * total / sum(r) OVER (PARTITION BY {axis}) AS r) FROM r{n})")
            n += 1
    out.append(f"f0 AS (SELECT CAST({BUDGET} AS DOUBLE) AS f)")
    for k in range(STEPS):
        out.append(f"f{k + 1} AS (SELECT max(f) * {BUDGET} / (sum(w * least(1.0, r / w * f)) / sum(w)) AS f FROM r{n}, f{k})")
    out.append(f"p AS (SELECT source, lang, topic, r / w AS ratio, least(1.0, r / w * f) AS p FROM r{n}, f{STEPS})")
    u = "CAST(CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '?')), 1, 8) AS BIGINT) AS DOUBLE) / 4294967296.0"
    return f"WITH {', '.join(out)} SELECT doc_id, source, lang, topic, CAST(n_tokens AS BIGINT) AS n_tokens, round(ratio, 6) AS ratio, round(p, 6) AS keep_prob, {u} < p AS kept FROM a JOIN p USING (source, lang, topic)"


ORACLE_SQL = {"op6_ipf_mixing": _sql()}
