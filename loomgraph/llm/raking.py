"""Mixing sources to target weights by iterative proportional fitting.

Documents are summed into cells (source, language, topic) of tokens. A mix holds a
fixed share ``KEEP`` of all tokens, whatever the size of the table. Cell weights (the
tokens wanted of a cell) are raked: scaled in turn so that the sums over each dimension
meet that share times its targets, and the sum of all meets the share itself. A cell
can't give more than it has, so after each step its weight is cut to its own tokens; what
is cut is raked onto the other cells in the steps that follow. Weight over tokens is the
probability with which the documents of a cell stay. A document stays if a hash of its
id, taken as a number in [0, 1), is below it. ``marginals`` reports how near targets and
kept tokens come; a target that asks for more than there is stays below by what lacks.

Everything is DataFrame functions. A null source, language or topic is a value of its
own; null and empty texts have no tokens and stay with their cell's probability, or
surely if the cell has no tokens at all. Documents of equal id share their fate.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from loomgraph.sources.session import durable

DIMENSIONS = ("source", "lang", "topic")
#: Share of all tokens that the mix holds.
KEEP = 0.8
#: Exponent that draws natural shares together to give the default targets; rounds; rounds of a plan.
TEMPER, ROUNDS, CHUNK = 0.9, 16, 4
#: Cells that one task rakes by windows; above, sums are aggregated and joined back.
ONE_TASK_CELLS = 200_000
#: Cells, and sums of cells, that are broadcast; above, the join shuffles.
BROADCAST_CELLS = 500_000
SEED = "mix-1:"
#: Question marks by which a text is a dialogue.
QUESTIONS = 3


def topic_of(text: Column) -> Column:
    """A coarse topic by the shape of a text; the first that fits."""
    return (
        F.when(F.contains(text, F.lit("icense")) | F.contains(text, F.lit("opyright")), "license")
        .when(F.contains(text, F.lit(" | ")) | F.contains(text, F.lit("\t")), "table")
        .when((F.contains(text, F.lit("{")) & F.contains(text, F.lit("}"))) | F.contains(text, F.lit(");")), "code")
        .when(F.contains(text, F.lit("://")) | F.contains(text, F.lit("www.")), "web")
        .when(F.contains(text, F.lit("@")), "contact")
        .when(F.length(text) - F.length(F.replace(text, F.lit("?"), F.lit(""))) >= QUESTIONS, "dialogue")
        .otherwise("prose")
    )


def topic_sql(text: str) -> str:
    """The same in SQL."""
    return f"""CASE WHEN contains({text}, 'icense') OR contains({text}, 'opyright') THEN 'license'
   WHEN contains({text}, ' | ') OR contains({text}, chr(9)) THEN 'table'
   WHEN (contains({text}, '{{') AND contains({text}, '}}')) OR contains({text}, ');') THEN 'code'
   WHEN contains({text}, '://') OR contains({text}, 'www.') THEN 'web'
   WHEN contains({text}, '@') THEN 'contact'
   WHEN length({text}) - length(replace({text}, '?', '')) >= {QUESTIONS} THEN 'dialogue' ELSE 'prose' END"""


def token_count(text: Column) -> Column:
    """Runs of characters other than ASCII white space."""
    return F.regexp_count(text, F.lit("[^ \\t\\n\\r\\x0B\\f]+")).cast("long")


def keyed(docs: DataFrame) -> DataFrame:
    """Every document with its cell, tokens and number in [0, 1)."""
    text = F.coalesce("text", F.lit(""))
    digits = F.substring(F.md5(F.concat(F.lit(SEED), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))).cast("binary")), 1, 8)
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.col("source").cast("string").alias("source"),
        F.col("lang").cast("string").alias("lang"),
        topic_of(text).alias("topic"),
        token_count(text).alias("n_tokens"),
        (F.conv(digits, 16, 10).cast("double") / F.lit(4294967296.0)).alias("draw"),
    )


def cells_of(rows: DataFrame) -> DataFrame:
    """Tokens of every cell that has any; sums leave each task before the shuffle."""
    return rows.groupBy(*DIMENSIONS).agg(F.sum("n_tokens").alias("tokens")).where("tokens > 0")


def _beside(cells: DataFrame, keys: list[str], sums: dict[str, Column], small: bool) -> DataFrame:
    """Cells with aggregates over all cells of equal keys: by windows within one task, or
    by an aggregate, combined before its shuffle, that is joined back."""
    if small:
        every = Window.partitionBy(*keys)
        return cells.select("*", *(c.over(every).alias(name) for name, c in sums.items()))
    found = cells.groupBy(*keys).agg(*(c.alias(name) for name, c in sums.items()))
    if not keys:
        return cells.crossJoin(F.broadcast(found))  # one row
    found = found.select(*(F.col(k).alias(f"__{k}") for k in keys), *sums)
    same = None
    for k in keys:
        each = F.col(k).eqNullSafe(F.col(f"__{k}"))
        same = each if same is None else same & each
    found = durable(found)
    return cells.join(F.broadcast(found) if found.count() <= BROADCAST_CELLS else found, same).drop(*(f"__{k}" for k in keys))


def with_targets(cells: DataFrame, temper: float = TEMPER, keep: float = KEEP, small: bool = True) -> DataFrame:
    """Cells with a target share for their value in each dimension: its natural share
    to the power ``temper``, made to sum to one."""
    out = _beside(cells.withColumn("weight", F.col("tokens").cast("double")), [], {"total": F.sum("weight")}, small)
    for d in DIMENSIONS:
        out = _beside(out, [d], {f"own_{d}": F.sum("weight"), f"n_{d}": F.count("*")}, small)
        out = out.withColumn(f"raw_{d}", F.pow(F.col(f"own_{d}") / F.col("total"), F.lit(temper)))
    out = _beside(out, [], {f"all_{d}": F.sum(F.col(f"raw_{d}") / F.col(f"n_{d}")) for d in DIMENSIONS}, small)
    return out.select(*DIMENSIONS, "tokens", "weight", (F.col("total") * F.lit(keep)).alias("aim"), *((F.col(f"raw_{d}") / F.col(f"all_{d}")).alias(f"want_{d}") for d in DIMENSIONS))


def with_given_targets(cells: DataFrame, targets: dict[str, DataFrame], keep: float = KEEP, small: bool = True) -> DataFrame:
    """Cells with given shares: for each dimension a table (value, share), each value once.
    A value that is not listed gets no tokens. Shares of the values that have tokens are
    made to sum to one; if none of a dimension is above zero, or one is below, it's an error."""
    out = _beside(cells.withColumn("weight", F.col("tokens").cast("double")), [], {"total": F.sum("weight")}, small)
    for d in DIMENSIONS:
        listed = targets[d].select(F.col("value").alias("__value"), F.col("share").cast("double").alias(f"share_{d}"))
        out = out.join(listed, F.col(d).eqNullSafe(F.col("__value")), "left").drop("__value").fillna({f"share_{d}": 0.0})
        out = _beside(out, [d], {f"n_{d}": F.count("*")}, small)
    out = durable(_beside(out, [], {f"all_{d}": F.sum(F.col(f"share_{d}") / F.col(f"n_{d}")) for d in DIMENSIONS}, small))
    worst = out.agg(*(F.min(f"share_{d}") for d in DIMENSIONS), *(F.min(f"all_{d}") for d in DIMENSIONS)).first()
    if any(x is not None and x < 0 for x in worst[:3]) or any(x is not None and x <= 0 for x in worst[3:]):
        raise ValueError("target shares must not be negative, and one of each dimension must be of a value that has tokens")
    return out.select(*DIMENSIONS, "tokens", "weight", (F.col("total") * F.lit(keep)).alias("aim"), *((F.col(f"share_{d}") / F.col(f"all_{d}")).alias(f"want_{d}") for d in DIMENSIONS))


def rake(cells: DataFrame, rounds: int = ROUNDS, small: bool = True) -> DataFrame:
    """Cells with ``weight`` scaled to the targets, and ``moved``, the largest change of a
    weight in the last round over ``aim``; a plan holds ``CHUNK`` rounds.

    A step scales the cells of a value to its aim and cuts each to its own tokens. The
    windows of one task need no shuffle."""
    for at in range(rounds):
        if small and at % CHUNK == 0:
            cells = cells.coalesce(1)
        if at == rounds - 1:
            cells = cells.withColumn("__was", F.col("weight"))
        for d in (*DIMENSIONS, None):
            cells = _beside(cells, [d] if d else [], {"__held": F.sum("weight")}, small)
            aim = F.col("aim") * F.col(f"want_{d}") if d else F.col("aim")
            cells = cells.withColumn("weight", F.when(F.col("__held") > 0, F.least(F.col("tokens").cast("double"), F.col("weight") * aim / F.col("__held"))).otherwise(F.lit(0.0))).drop("__held")
            if not small:
                cells = durable(cells)
        if small and at % CHUNK == CHUNK - 1 and at < rounds - 1:
            cells = durable(cells)
    return cells.withColumn("moved", F.abs(F.col("weight") - F.col("__was")) / F.col("aim")).drop("__was")


def raked_cells(rows: DataFrame, temper: float = TEMPER, targets: dict[str, DataFrame] | None = None, rounds: int = ROUNDS, keep: float = KEEP) -> tuple[DataFrame, int]:
    """The raked cells of keyed documents, and how many there are."""
    cells = durable(cells_of(rows))
    n = cells.count()
    small = n <= ONE_TASK_CELLS
    if small:
        cells = cells.coalesce(1)
    aimed = durable(with_given_targets(cells, targets, keep, small) if targets else with_targets(cells, temper, keep, small))
    return durable(rake(aimed, rounds, small)), n


def probabilities(rows: DataFrame, temper: float = TEMPER, targets: dict[str, DataFrame] | None = None, rounds: int = ROUNDS, keep: float = KEEP) -> tuple[DataFrame, int]:
    """(source, lang, topic, probability), and the number of cells."""
    raked, n = raked_cells(rows, temper, targets, rounds, keep)
    return raked.select(*DIMENSIONS, (F.col("weight") / F.col("tokens")).alias("probability")), n


def marginals(docs: DataFrame, temper: float = TEMPER, targets: dict[str, DataFrame] | None = None, rounds: int = ROUNDS, keep: float = KEEP) -> DataFrame:
    """(dimension, value, tokens, target, raked, kept): the tokens of each value, the share
    of the mix that it should have, has by the raked weights, and has among the tokens of
    the documents that stay. A target is out of reach where target * KEEP * all tokens
    exceeds the value's tokens."""
    raked, n = raked_cells(keyed(docs), temper, targets, rounds, keep)
    chances = raked.select(*DIMENSIONS, (F.col("weight") / F.col("tokens")).alias("probability"))
    kept = _joined(keyed(docs), chances, n).where("draw < probability").groupBy(*DIMENSIONS).agg(F.sum("n_tokens").alias("kept"))
    kept = kept.select(*(F.col(d).alias(f"__{d}") for d in DIMENSIONS), "kept")
    same = F.lit(True)
    for d in DIMENSIONS:
        same = same & F.col(d).eqNullSafe(F.col(f"__{d}"))
    both = durable(raked.join(kept, same, "left").fillna({"kept": 0}))
    out = None
    for d in DIMENSIONS:
        each = both.groupBy(F.lit(d).alias("dimension"), F.col(d).alias("value")).agg(F.sum("tokens").alias("tokens"), F.first(f"want_{d}").alias("target"), F.sum("weight").alias("raked"), F.sum("kept").alias("kept"))
        out = each if out is None else out.unionByName(each)
    sums = both.agg(F.sum("weight").alias("w"), F.sum("kept").alias("k")).first()
    share = lambda c, of: (F.col(c) / F.lit(float(of))) if of else F.lit(0.0)
    return out.select("dimension", "value", "tokens", "target", share("raked", sums["w"]).alias("raked"), share("kept", sums["k"]).alias("kept"))


def _joined(rows: DataFrame, chances: DataFrame, n: int) -> DataFrame:
    named = chances.select(*(F.col(d).alias(f"__{d}") for d in DIMENSIONS), "probability")
    same = None
    for d in DIMENSIONS:
        each = F.col(d).eqNullSafe(F.col(f"__{d}"))
        same = each if same is None else same & each
    joined = rows.join(F.broadcast(named) if n <= BROADCAST_CELLS else named, same, "left")
    return joined.withColumn("probability", F.coalesce("probability", F.lit(1.0)))


def mix_documents(docs: DataFrame, temper: float = TEMPER, targets: dict[str, DataFrame] | None = None, keep: float = KEEP) -> DataFrame:
    """Cell, tokens, probability and fate of every document."""
    rows = keyed(docs)
    chances, n = probabilities(rows, temper, targets, keep=keep)
    return _joined(rows, chances, n).select(
        "doc_id", *DIMENSIONS, "n_tokens", F.round("probability", 6).alias("probability"), (F.col("draw") < F.col("probability")).alias("kept")
    )


def kept_documents(docs: DataFrame, temper: float = TEMPER, targets: dict[str, DataFrame] | None = None, keep: float = KEEP) -> DataFrame:
    """Rows of ``docs`` that stay; columns as they are. The documents aren't shuffled."""
    chances, n = probabilities(keyed(docs), temper, targets, keep=keep)
    text = F.coalesce("text", F.lit(""))
    digits = F.substring(F.md5(F.concat(F.lit(SEED), F.coalesce(F.col("doc_id").cast("string"), F.lit("none"))).cast("binary")), 1, 8)
    draw = F.conv(digits, 16, 10).cast("double") / F.lit(4294967296.0)
    named = chances.select(*(F.col(d).alias(f"__{d}") for d in DIMENSIONS), F.col("probability").alias("__probability"))
    same = (
        docs["source"].cast("string").eqNullSafe(F.col("__source"))
        & docs["lang"].cast("string").eqNullSafe(F.col("__lang"))
        & topic_of(text).eqNullSafe(F.col("__topic"))
    )
    joined = docs.join(F.broadcast(named) if n <= BROADCAST_CELLS else named, same, "left")
    return joined.where(draw < F.coalesce("__probability", F.lit(1.0))).select(*(F.col(f"`{c}`") for c in docs.columns))


def oracle(temper: float = TEMPER, rounds: int = ROUNDS, keep: float = KEEP) -> str:
    """The same in SQL, the rounds unrolled."""
    parts = [
        f"""rows_ AS (SELECT doc_id, source, lang, {topic_sql("coalesce(text, '')")} AS topic,
  CAST(len(regexp_extract_all(coalesce(text, ''), '[^ \\t\\n\\r\\x0B\\f]+')) AS BIGINT) AS n_tokens,
  CAST(CAST('0x' || substr(md5('{SEED}' || coalesce(CAST(doc_id AS VARCHAR), 'none')), 1, 8) AS BIGINT) AS DOUBLE) / 4294967296.0 AS draw
  FROM documents)""",
        "cells AS (SELECT source, lang, topic, CAST(sum(n_tokens) AS DOUBLE) AS tokens FROM rows_ GROUP BY ALL HAVING sum(n_tokens) > 0)",
        "shares AS (SELECT *, tokens AS weight, sum(tokens) OVER () AS total, "
        + ", ".join(f"pow(sum(tokens) OVER (PARTITION BY {d}) / sum(tokens) OVER (), {temper}) AS raw_{d}, count(*) OVER (PARTITION BY {d}) AS n_{d}" for d in DIMENSIONS)
        + " FROM cells)",
        f"r0 AS (SELECT source, lang, topic, tokens, weight, total * {keep} AS aim, " + ", ".join(f"raw_{d} / sum(raw_{d} / n_{d}) OVER () AS want_{d}" for d in DIMENSIONS) + " FROM shares)",
    ]
    steps = [(f"aim * want_{d}", f"PARTITION BY {d}") for d in DIMENSIONS] + [("aim", "")]
    for i in range(rounds * len(steps)):
        aim, by = steps[i % len(steps)]
        parts.append(f"r{i + 1} AS MATERIALIZED (SELECT * REPLACE (least(tokens, weight * ({aim}) / sum(weight) OVER ({by})) AS weight) FROM r{i})")
    parts.append(f"chances AS (SELECT source, lang, topic, weight / tokens AS p FROM r{rounds * len(steps)})")
    return (
        "WITH " + ",\n".join(parts) + "\nSELECT d.doc_id, d.source, d.lang, d.topic, d.n_tokens, round(coalesce(c.p, 1.0), 6) AS probability, d.draw < coalesce(c.p, 1.0) AS kept\n"
        "FROM rows_ d LEFT JOIN chances c ON d.source IS NOT DISTINCT FROM c.source AND d.lang IS NOT DISTINCT FROM c.lang AND d.topic IS NOT DISTINCT FROM c.topic"
    )
