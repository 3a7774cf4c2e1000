"""Mixing sources to target weights: iterative proportional fitting (raking) of token weights, then calibrated sampling. DataFrame functions only.

Token counts are summed by cell (source, language, topic); cells are raked in turn to the target share of each source, language and topic, for `rounds` rounds or, with a tolerance, until no
share is further than that from its target. gaps() states how far the weights are from their targets.
A document's inclusion probability is its cell's weight over the largest weight of any cell times `rate`, so expected token shares follow the raked targets and no probability is over 1;
the draw is a hash of the id, so it repeats. resample() draws with repetition instead: no document goes for want of rare ones, as their cells' documents come several times.

Targets default to tempered shares: each marginal's token share to the power TEMPER, scaled to one. Given targets name the share of some values; values that are not named
get the rest in proportion to their tokens.

Topics come from the form of a text by built-in functions (topic()).

Defined results: null source or language is a category of its own (empty name); null and empty texts have no tokens, weight like their cell's, and cells without tokens have weight 1;
repeated rows count each and draw alike, ties in the draw cannot occur between a hash and its bound; an empty table gives no rows; all columns stay where the documents are kept, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from routeweave.llm.common import materialize

TEMPER = 0.7
ROUNDS = 12
STRIDE = 4  # rounds between two written tables
MARGINALS = ("source", "lang", "topic")
SALT = "mix"


def n_tokens(text: str = "text") -> Column:
    """Words between ASCII white space."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"[^ \t-\r]+")), F.lit(0)).cast("long")


def topic(text: str = "text") -> Column:
    """The form of a text: rows of tables, shouting, lists, or prose, by shares of bytes."""
    t = F.col(text)
    n = F.octet_length(t)
    share = lambda mark: (n - F.octet_length(F.replace(t, F.lit(mark), F.lit("")))) / n
    return F.when(F.coalesce(n, F.lit(0)) == 0, "empty").when(share("|") > 0.01, "table").when(share("!") > 0.02, "shouting").when(share("\n") > 0.02, "list").otherwise("prose")


def uniform(id_col: str = "doc_id") -> Column:
    """A number in [0, 1) from the md5 of the id, equal in any engine."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(SALT), F.coalesce(F.col(id_col).cast("string"), F.lit("null")))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def with_cells(docs: DataFrame) -> DataFrame:
    """The documents' ids, marginals and token counts."""
    return docs.select("doc_id", *(F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("source", "lang")), topic().alias("topic"), n_tokens().alias("n_tokens"))


def target_shares(cells: DataFrame, by: str, given: dict[str, float] | None, temper: float = TEMPER) -> DataFrame:
    """by, share: the target share of each value that has tokens."""
    sums = cells.groupBy(by).agg(F.sum("tokens").alias("t")).where("t > 0")
    if not given:
        sums = sums.withColumn("p", F.pow(F.col("t").cast("double"), F.lit(temper)))
        return sums.select(by, (F.col("p") / total(sums, F.sum("p"))).alias("share"))
    named = F.create_map(*(F.lit(x) for kv in given.items() for x in kv))
    g = sums.withColumn("g", F.try_element_at(named, F.col(by)))
    free = F.greatest(F.lit(1.0) - F.coalesce(total(g, F.sum("g")), F.lit(0.0)), F.lit(0.0))
    raw = g.withColumn("s", F.coalesce("g", free * F.col("t") / total(g, F.sum(F.when(F.col("g").isNull(), F.col("t"))))))
    return raw.select(by, (F.col("s") / total(raw, F.sum("s"))).alias("share"))


def total(rows: DataFrame, value: Column) -> Column:
    """An aggregate over all rows as a scalar subquery."""
    return rows.agg(value).scalar()


def rake(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, temper: float = TEMPER, tolerance: float | None = None) -> DataFrame:
    """source, lang, topic, tokens, weight, to_*: each cell's tokens times weight meet the marginals' target shares (to_*) of the total."""
    live = cells.where("tokens > 0")
    live = live.withColumn("x", F.col("tokens").cast("double") / total(live, F.sum("tokens")))
    for by in MARGINALS:
        live = live.join(target_shares(cells, by, (targets or {}).get(by), temper).withColumnRenamed("share", f"to_{by}"), by)
    live = materialize(live, "rake")
    for i in range(rounds):
        for by in MARGINALS:
            live = live.withColumn("x", F.col("x") * F.col(f"to_{by}") / F.sum("x").over(Window.partitionBy(by)))
        if i % STRIDE == STRIDE - 1:
            live = materialize(live, "rake")
            if tolerance is not None and gaps_of(live).where(F.col("gap") > tolerance).isEmpty():
                break
    return live.select(*MARGINALS, "tokens", (F.col("x") * total(live, F.sum("tokens")) / F.col("tokens")).alias("weight"), "x", *(f"to_{by}" for by in MARGINALS))


def gaps_of(raked: DataFrame) -> DataFrame:
    """marginal, value, target, reached, gap of every value: what raking leaves between the target shares and the weighted ones."""
    parts = [raked.groupBy(F.lit(by).alias("marginal"), F.col(by).alias("value")).agg(F.first(f"to_{by}").alias("target"), F.sum("x").alias("reached")) for by in MARGINALS]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).withColumn("gap", F.abs(F.col("target") - F.col("reached")))


def counted(docs: DataFrame) -> DataFrame:
    """source, lang, topic, tokens, rows: the cells of all documents."""
    return materialize(with_cells(docs).groupBy(*MARGINALS).agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("rows")), "cells")


def gaps(docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, temper: float = TEMPER, tolerance: float | None = None) -> DataFrame:
    return gaps_of(rake(counted(docs), targets, rounds, temper, tolerance))


def weighted(docs: DataFrame, targets: dict[str, dict[str, float]] | None, rounds: int, temper: float, tolerance: float | None) -> DataFrame:
    """source, lang, topic, rows, weight of every cell."""
    cells = counted(docs)
    weights = rake(cells, targets, rounds, temper, tolerance).select(*MARGINALS, "weight")
    return materialize(cells.select(*MARGINALS, "rows").join(weights, list(MARGINALS), "left").withColumn("weight", F.coalesce("weight", F.lit(1.0))), "weights")


def calibrated(docs: DataFrame, rate: float, targets: dict[str, dict[str, float]] | None, rounds: int, temper: float, tolerance: float | None) -> DataFrame:
    """source, lang, topic, weight, probability of every cell."""
    all_cells = weighted(docs, targets, rounds, temper, tolerance)
    share = F.least(F.lit(1.0), F.lit(rate) * F.col("weight") / total(all_cells, F.max("weight")))
    return materialize(all_cells.select(*MARGINALS, F.round("weight", 6).alias("weight"), F.round(share, 6).alias("probability")), "share")


def copies(docs: DataFrame, rate: float, targets: dict[str, dict[str, float]] | None, rounds: int, temper: float, tolerance: float | None) -> DataFrame:
    """source, lang, topic, copies of every cell: how often each of its documents is expected. All copies are at most as many as `rate` times the documents; no cell is capped."""
    all_cells = weighted(docs, targets, rounds, temper, tolerance)
    fit = F.least(F.lit(1.0), total(all_cells, F.sum("rows")) / total(all_cells, F.sum(F.col("rows") * F.col("weight"))))
    return materialize(all_cells.select(*MARGINALS, F.round(F.lit(rate) * fit * F.col("weight"), 6).alias("copies")), "copies")


def sampled(docs: DataFrame, rate: float = 1.0, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, source, lang, topic, n_tokens, weight, probability, kept of every document."""
    share = calibrated(docs, rate, targets, rounds, TEMPER, None)
    return with_cells(docs).join(share, list(MARGINALS)).select("doc_id", *MARGINALS, "n_tokens", "weight", "probability", (uniform() < F.col("probability")).alias("kept"))


def drawn(docs: DataFrame, share: DataFrame) -> DataFrame:
    """row (the document as one column, so that none of its names meets one of the cells'), draw and the columns of its cell."""
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    own = docs.select(row, *(F.coalesce(F.col(c).cast("string"), F.lit("")).alias(c) for c in ("source", "lang")), topic().alias("topic"), uniform().alias("draw"))
    return own.join(share, list(MARGINALS))


def sample(docs: DataFrame, rate: float = 1.0, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, temper: float = TEMPER, tolerance: float | None = None) -> DataFrame:
    """The documents drawn; columns stay."""
    share = calibrated(docs, rate, targets, rounds, temper, tolerance)
    return drawn(docs, share).where(F.col("draw") < F.col("probability")).select("row.*")


def resample(docs: DataFrame, rate: float = 1.0, targets: dict[str, dict[str, float]] | None = None, rounds: int = ROUNDS, temper: float = TEMPER, tolerance: float | None = None) -> DataFrame:
    """The documents drawn, rare cells' ones several times; columns stay. A document comes as often as the whole part of its expected copies says, and once more if its draw is below the rest."""
    n, whole = F.col("copies"), F.floor("copies")
    times = (whole + (F.col("draw") < n - whole).cast("int")).cast("int")
    return drawn(docs, copies(docs, rate, targets, rounds, temper, tolerance)).select("row", F.explode(F.array_repeat(F.lit(0), times))).select("row.*")


# SQL of op6's rows for DuckDB; the rounds of raking are a recursion over all cells.
ORACLE = f"""
WITH RECURSIVE d AS (
  SELECT doc_id, coalesce(source, '') AS source, coalesce(lang, '') AS lang, coalesce(text, '') AS t, strlen(coalesce(text, '')) AS n FROM documents
), r AS (
  SELECT doc_id, source, lang,
    CASE WHEN n = 0 THEN 'empty' WHEN (n - strlen(replace(t, '|', ''))) / n > 0.01 THEN 'table' WHEN (n - strlen(replace(t, '!', ''))) / n > 0.02 THEN 'shouting'
      WHEN (n - strlen(replace(t, chr(10), ''))) / n > 0.02 THEN 'list' ELSE 'prose' END AS topic,
    len(regexp_extract_all(t, '[^ \\t-\\r]+'))::BIGINT AS n_tokens FROM d
), c AS (SELECT source, lang, topic, sum(n_tokens)::BIGINT AS tokens FROM r GROUP BY ALL),
s0 AS (SELECT source, sum(tokens) AS t FROM c GROUP BY 1 HAVING sum(tokens) > 0),
l0 AS (SELECT lang, sum(tokens) AS t FROM c GROUP BY 1 HAVING sum(tokens) > 0),
t0 AS (SELECT topic, sum(tokens) AS t FROM c GROUP BY 1 HAVING sum(tokens) > 0),
live AS (
  SELECT source, lang, topic, tokens, tokens::DOUBLE / sum(tokens) OVER () AS x, ts, tl, tt FROM c
  JOIN (SELECT source, pow(t::DOUBLE, {TEMPER}) / sum(pow(t::DOUBLE, {TEMPER})) OVER () AS ts FROM s0) USING (source)
  JOIN (SELECT lang, pow(t::DOUBLE, {TEMPER}) / sum(pow(t::DOUBLE, {TEMPER})) OVER () AS tl FROM l0) USING (lang)
  JOIN (SELECT topic, pow(t::DOUBLE, {TEMPER}) / sum(pow(t::DOUBLE, {TEMPER})) OVER () AS tt FROM t0) USING (topic)
  WHERE tokens > 0
), rounds AS (
  SELECT 0 AS i, source, lang, topic, tokens, x, ts, tl, tt FROM live
  UNION ALL
  SELECT i + 1, source, lang, topic, tokens, x2 * tt / sum(x2) OVER (PARTITION BY topic), ts, tl, tt FROM (
    SELECT *, x1 * tl / sum(x1) OVER (PARTITION BY lang) AS x2 FROM (SELECT *, x * ts / sum(x) OVER (PARTITION BY source) AS x1 FROM rounds WHERE i < {ROUNDS})
  )
), w AS (SELECT source, lang, topic, x * sum(tokens) OVER () / tokens AS weight FROM rounds WHERE i = {ROUNDS}),
a AS (SELECT c.source, c.lang, c.topic, coalesce(weight, 1.0) AS weight FROM c LEFT JOIN w USING (source, lang, topic)),
p AS (SELECT source, lang, topic, round(weight, 6) AS weight, round(least(1.0, weight / max(weight) OVER ()), 6) AS probability FROM a)
SELECT doc_id, source, lang, topic, n_tokens, weight, probability, ('0x' || substr(md5('{SALT}:' || coalesce(doc_id::VARCHAR, 'null')), 1, 8))::BIGINT / 4294967296.0 < probability AS kept
FROM r JOIN p USING (source, lang, topic)
"""
