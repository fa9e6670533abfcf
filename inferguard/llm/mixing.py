"""Mixing sources to target weights by iterative proportional fitting, DataFrame functions only.

Token weights of the cells (source, lang, topic) are raked to the three marginals in turn;
documents are then drawn with their cell's calibrated probability. Only cells take part in the
iteration; documents are read twice and never shuffled where the cell table is small.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD, set_aside, stored

DIMENSIONS = ("source", "lang", "topic")
#: Columns that ``calibrated`` adds; columns of the input with these names are replaced.
ADDED = ("mix_source", "mix_lang", "mix_topic", "mix_tokens", "mix_p", "mix_salt", "probability", "chosen")
#: Cells up to this many rows are broadcast; beyond it a salted join is used.
BROADCAST_CELLS = 50_000


def topic_of(text: Column) -> Column:
    """A coarse surface topic; documents without any mark are prose."""
    return (
        F.when(text.contains(" | "), "table").when(text.contains("icense"), "licence").when(text.contains("@"), "contact")
        .when(F.regexp_count(text, F.lit("[0-9]")) * 50 > F.length(text), "numeric").otherwise("prose")
    )


def uniform(key: Column, seed: str) -> Column:
    """A number in [0, 1) that depends on the key alone, equal in any engine with MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(key.cast("string"), F.lit("null")))), 1, 8), 16, 10).cast("double") / float(2**32)


def described(docs: DataFrame) -> DataFrame:
    """``docs`` with mix_source, mix_lang, mix_topic and mix_tokens; null labels become '(none)'."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.withColumns({
        "mix_source": F.coalesce(F.col("source").cast("string"), F.lit("(none)")),
        "mix_lang": F.coalesce(F.col("lang").cast("string"), F.lit("(none)")),
        "mix_topic": topic_of(text),
        "mix_tokens": F.regexp_count(text, F.lit(WORD)).cast("long"),
    })


def rake(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, flatten: float = 0.5, rounds: int = 9) -> DataFrame:
    """cells (mix_source, mix_lang, mix_topic, tokens) plus the raked ``weight``.

    ``targets`` gives shares by dimension and label; labels it leaves out get nothing. A
    dimension without targets aims at shares proportional to tokens ** ``flatten``.
    """
    df = cells.where("tokens > 0").withColumn("weight", F.col("tokens").cast("double"))
    for d in DIMENSIONS:
        key = f"mix_{d}"
        if targets and d in targets:
            share = F.create_map(*[F.lit(x) for pair in targets[d].items() for x in pair])
            df = df.withColumn(f"aim_{d}", F.coalesce(F.element_at(share, F.col(key)), F.lit(0.0)).cast("double"))
        else:
            marginal = df.groupBy(key).agg(F.pow(F.sum("tokens").cast("double"), F.lit(flatten)).alias("raw"))
            total = marginal.agg(F.sum("raw").alias("raw_total"))
            df = df.join(marginal.crossJoin(F.broadcast(total)).select(key, (F.col("raw") / F.col("raw_total")).alias(f"aim_{d}")), key)
    df = stored(df, "cells")
    for i in range(rounds):
        for d in DIMENSIONS:
            held = F.sum("weight").over(W.partitionBy(f"mix_{d}"))
            df = df.withColumn("weight", F.when(held > 0, F.col("weight") * F.col(f"aim_{d}") / held).otherwise(0.0))
        if i % 3 == 2 or i == rounds - 1:
            df = stored(df, "cells")
    return df


def filled(df: DataFrame, keys: list[str], has: str, aim: str) -> DataFrame:
    """``df`` with ``weight`` scaled by one factor for each group of ``keys``, so that the sum of
    least(weight, ``has``) is the group's ``aim``; where all it has is less, every row is just full.

    The sum is piecewise linear in the factor, with a corner where a row becomes full.
    """
    group = W.partitionBy(*keys)
    below = group.orderBy("fill_at").rowsBetween(W.unboundedPreceding, 0)
    df = df.withColumn("fill_at", F.col(has) / F.col("weight")).withColumns({
        "fill_has": F.sum(has).over(below), "fill_weight": F.sum("weight").over(below), "fill_all": F.sum("weight").over(group),
    })
    full = F.col("fill_has") + F.col("fill_at") * (F.col("fill_all") - F.col("fill_weight")) <= F.col(aim) * (1 + 1e-12)
    df = df.withColumn("fill_full", full).withColumns({
        "fill_has": F.coalesce(F.sum(F.when(F.col("fill_full"), F.col(has))).over(group), F.lit(0.0)),
        "fill_rest": F.sum(F.when(~F.col("fill_full"), F.col("weight"))).over(group),
        "fill_last": F.max("fill_at").over(group),
    })
    factor = F.when(F.col("fill_rest").isNull(), F.col("fill_last")).otherwise((F.col(aim) - F.col("fill_has")) / F.col("fill_rest"))
    return df.withColumn("weight", F.col("weight") * factor).drop("fill_at", "fill_has", "fill_weight", "fill_all", "fill_full", "fill_rest", "fill_last")


def rake_within(cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = 0.5, flatten: float = 0.5, rounds: int = 120, settled: float = 1e-6) -> DataFrame:
    """cells (mix_source, mix_lang, mix_topic, tokens) plus ``weight``: tokens to draw, never more than the cell has.

    Targets as in ``rake``; cells of a label without a share are left out, and the drawn total is
    ``budget`` times all tokens or all that the other cells have. A label whose share asks for more
    than it has gives all it has (``reach_*``, in tokens, beside the asked share ``aim_*``), the rest
    goes to its dimension's other labels in proportion. Cells are raked to these
    reachable marginals with their tokens as a bound, until every marginal is within ``settled``
    of the total; after ``rounds`` the last dimension alone is met, and so is the total.
    """
    df = cells.where("tokens > 0").withColumn("has", F.col("tokens").cast("double"))
    drawn = df.agg(F.sum("has") * budget).first()[0] or 0.0
    for d in DIMENSIONS:
        key = f"mix_{d}"
        if targets and d in targets:
            share = F.create_map(*[F.lit(x) for pair in targets[d].items() for x in pair])
            df = df.withColumn(f"aim_{d}", F.coalesce(F.element_at(share, F.col(key)), F.lit(0.0)).cast("double"))
        else:
            marginal = df.groupBy(key).agg(F.pow(F.sum("has"), F.lit(flatten)).alias("raw"))
            total = marginal.agg(F.sum("raw").alias("raw_total"))
            df = df.join(marginal.crossJoin(F.broadcast(total)).select(key, (F.col("raw") / F.col("raw_total")).alias(f"aim_{d}")), key)
    df = stored(df.where(" and ".join(f"aim_{d} > 0" for d in DIMENSIONS)), "cells")
    drawn = min(drawn, df.agg(F.sum("has")).first()[0] or 0.0)
    for d in DIMENSIONS:
        marginal = df.groupBy(f"mix_{d}").agg(F.sum("has").alias("label_has"), F.first(f"aim_{d}").alias("weight")).withColumns({"one": F.lit(0), "drawn": F.lit(drawn)})
        reach = filled(marginal, ["one"], "label_has", "drawn").select(f"mix_{d}", F.least("weight", "label_has").alias(f"reach_{d}"))
        df = df.join(reach, f"mix_{d}")
    df = stored(df.withColumn("weight", F.col("has")), "cells")
    for i in range(rounds):
        off = []
        for d in DIMENSIONS:
            if i % 3 == 2:
                off.append(F.abs(F.sum(F.least("weight", "has")).over(W.partitionBy(f"mix_{d}")) - F.col(f"reach_{d}")))
                df = df.withColumn("off", off[0] if len(off) == 1 else F.greatest("off", off[-1]))
            df = filled(df, [f"mix_{d}"], "has", f"reach_{d}")
        if i % 3 == 2:
            df = stored(df, "cells")
            if (df.agg(F.max("off")).first()[0] or 0.0) <= settled * drawn:
                break
            df = df.drop("off")
    return df.withColumn("weight", F.least("weight", "has")).drop("off", "has")


def target_report(raked: DataFrame, within: float = 1e-3) -> DataFrame:
    """One row per label of ``rake_within``'s cells: dimension, label, tokens, asked, reachable and fitted shares, met.

    ``met`` is false where the asked share of the drawn tokens is missed by more than ``within``.
    """
    parts = []
    total = raked.agg(F.sum("weight").alias("drawn"))
    for d in DIMENSIONS:
        label = raked.groupBy(F.col(f"mix_{d}").alias("label")).agg(F.sum("tokens").alias("n_tokens"), F.first(f"aim_{d}").alias("asked"), F.first(f"reach_{d}").alias("reach"), F.sum("weight").alias("held"))
        parts.append(label.crossJoin(F.broadcast(total)).select(F.lit(d).alias("dimension"), "label", "n_tokens", "asked", (F.col("reach") / F.col("drawn")).alias("reachable"), (F.col("held") / F.col("drawn")).alias("fitted")))
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).withColumn("met", F.abs(F.col("fitted") - F.col("asked")) <= within)


def cells_of(seen: DataFrame) -> DataFrame:
    return stored(seen.groupBy("mix_source", "mix_lang", "mix_topic").agg(F.sum("mix_tokens").alias("tokens")), "cells")


def calibrated(docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = 0.5, seed: str = "mix", flatten: float = 0.5, rounds: int = 9, id_col: str = "doc_id", bounded: bool = False) -> DataFrame:
    """``docs`` with mix_* columns, probability and chosen.

    A cell is asked for ``budget`` times all tokens times its raked share; a document's
    probability is what its cell asks for over what the cell has, at most one. Documents
    without a word have probability zero; rows that repeat an id share its fate, rows without one
    share one too; columns of ``docs`` named like an added one are replaced. What a cell cannot give is lost, as in the SQL of
    op8_mixing; ``bounded`` passes it on by ``rake_within``, and takes no ``rounds``.
    """
    seen = described(docs.drop(*ADDED))
    cells = cells_of(seen)
    if bounded:
        raked = rake_within(cells, targets, budget, flatten)
        return drawn_by(seen, cells, raked.select(*[f"mix_{d}" for d in DIMENSIONS], F.round(F.col("weight") / F.col("tokens"), 9).alias("mix_p")), seed, id_col)
    raked = rake(cells, targets, flatten, rounds)
    sums = raked.agg(F.sum("weight").alias("all_weight"), F.sum("tokens").alias("all_tokens"))
    asked = raked.crossJoin(F.broadcast(sums)).select(
        "mix_source", "mix_lang", "mix_topic",
        F.round(F.least(F.lit(1.0), F.lit(budget) * F.col("all_tokens") * F.col("weight") / F.col("all_weight") / F.col("tokens")), 9).alias("mix_p"),
    )
    return drawn_by(seen, cells, asked, seed, id_col)


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The chosen rows of ``docs`` with its own columns, whatever they are called."""
    safe, back = set_aside(docs, ADDED, ("doc_id", "text", "lang", "source"))
    return back(calibrated(safe, **options).where("chosen"))


def drawn_by(seen: DataFrame, cells: DataFrame, asked: DataFrame, seed: str, id_col: str) -> DataFrame:
    """``seen`` with the probability of its cell and what is chosen by it."""
    keys = ["mix_source", "mix_lang", "mix_topic"]
    if cells.count() <= BROADCAST_CELLS:
        joined = seen.join(F.broadcast(asked), keys, "left")
    else:
        salt = F.explode(F.sequence(F.lit(0), F.lit(31)))
        joined = seen.withColumn("mix_salt", F.pmod(F.xxhash64(id_col), F.lit(32)).cast("int")).join(asked.withColumn("mix_salt", salt), [*keys, "mix_salt"], "left").drop("mix_salt")
    out = joined.withColumn("probability", F.coalesce("mix_p", F.lit(0.0))).drop("mix_p")
    return out.withColumn("chosen", uniform(F.col(id_col), seed) < F.col("probability"))
