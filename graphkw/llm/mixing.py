"""Mixing sources to target weights by iterative proportional fitting; DataFrame functions only.

Documents fall into cells of source, language and topic; a cell's mass is its tokens (white-space
words). A dimension's goals are its target shares of the tokens to keep; no value can give more than it
holds, so goals beyond that stop there and the rest is dealt to the other values by their shares. Raking
scales the cells' weights until the three marginals meet their goals; a weight stops at its cell's mass,
and later sweeps make the others up for it. A cell's inclusion probability is weight over mass. A document
is kept when a hash of its id, read as a number in [0, 1), lies under its probability: the same rows at
every run. ``balance`` gives target, goal and reached share of each value.

Edge cases: null source or lang form a cell of their own (''), null texts have no tokens; a cell
without tokens has probability 1; a null doc_id hashes as ''; an empty table gives no rows; input columns
named like the cells' are kept by ``mix`` as they were.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphkw.llm import common

DIMS = ("source", "lang", "topic")
#: Sweeps over the three dimensions; a table is written after every WRITE_EVERY of them.
SWEEPS = 16
WRITE_EVERY = 4
#: Default targets: shares proportional to the marginal mass to this power (below 1 lifts small ones).
FLATTEN = 0.5
KEEP = 0.7
#: Cells up to which their probabilities are broadcast.
BROADCAST_CELLS = 100_000


def token_count(text: Column) -> Column:
    return F.size(F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")).cast("long")


def topic_of(text: Column, tokens: Column) -> Column:
    """A coarse kind of text: brief, numeric, long or prose."""
    digits = F.length(text) - F.length(F.translate(text, "0123456789", ""))
    return F.when(tokens < 50, "brief").when(digits * 20 > F.length(text), "numeric").when(tokens >= 1000, "long").otherwise("prose")


def with_cells(documents: DataFrame) -> DataFrame:
    """documents plus mix_source, mix_lang, mix_topic, mix_tokens, mix_u."""
    text = F.coalesce("text", F.lit(""))
    out = documents.withColumn("mix_tokens", token_count(text))
    u = (F.conv(F.substring(F.md5(F.concat(F.lit("mix:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))), 1, 8), 16, 10).cast("double") + 0.5) / 4294967296.0
    return out.withColumns({"mix_source": F.coalesce("source", F.lit("")), "mix_lang": F.coalesce("lang", F.lit("")), "mix_topic": topic_of(text, F.col("mix_tokens")), "mix_u": u})


def goals(cells: DataFrame, d: str, targets: DataFrame | None, keep: float, flatten: float) -> DataFrame:
    """mix_<d>, share, goal_<d>: tokens to keep of each value of a dimension, at most what it holds.

    Values are taken by share over mass, greatest first: the first whose part of what is left fits fixes the scale.
    """
    c = f"mix_{d}"
    marginal = cells.where("mass > 0").groupBy(c).agg(F.sum("mass").cast("double").alias("m"))
    if targets is None:
        marginal = marginal.withColumn("s", F.pow("m", F.lit(flatten)))
    else:
        marginal = marginal.join(targets.where(F.col("dim") == d).select(F.col("value").alias(c), F.col("share").alias("s")), c, "left").fillna(0.0, ["s"])
    order = Window.orderBy(F.desc(F.col("s") / F.col("m")), c)  # one row per value of the dimension
    before, whole = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    room = F.lit(keep) * F.sum("m").over(whole) - F.coalesce(F.sum("m").over(before), F.lit(0.0))
    left = F.sum("s").over(whole) - F.coalesce(F.sum("s").over(before), F.lit(0.0))
    scaled = marginal.withColumns({"scale": F.when(left > 0, room / left), "at": F.row_number().over(order), "all_s": F.sum("s").over(whole)})
    scale = F.min_by("scale", F.when((F.col("scale") * F.col("s") <= F.col("m")) & (F.col("scale") >= 0), F.col("at"))).over(Window.partitionBy())
    return scaled.select(c, (F.col("s") / F.col("all_s")).alias("share"), F.least("m", F.coalesce(scale * F.col("s"), "m")).alias(f"goal_{d}"))


def rake(cells: DataFrame, targets: DataFrame | None = None, keep: float = KEEP, sweeps: int = SWEEPS, flatten: float = FLATTEN) -> DataFrame:
    """cells (mix_source, mix_lang, mix_topic, mass) -> the same plus ``weight``, the tokens to keep, at most mass.

    targets: dim, value, share; by default the marginal masses to the power ``flatten``. Cells without mass go.
    """
    cols = [f"mix_{d}" for d in DIMS]
    now = cells.where("mass > 0").withColumn("weight", F.col("mass").cast("double"))
    for d, c in zip(DIMS, cols):
        now = now.join(goals(cells, d, targets, keep, flatten).drop("share"), c)
    now = common.written(now, "raking")
    for first in range(0, sweeps, WRITE_EVERY):
        step = now
        for _ in range(first, min(sweeps, first + WRITE_EVERY)):
            for d, c in zip(DIMS, cols):
                have = F.sum("weight").over(Window.partitionBy(c))
                scaled = F.when(have > 0, F.col("weight") * F.col(f"goal_{d}") / have).otherwise(F.lit(0.0))
                step = step.withColumn("weight", F.least(F.col("mass").cast("double"), scaled))
        before, now = now, common.written(step, "raking")
        common.forget(before)
    return now.select(*cols, "mass", "weight")


def balance(cells: DataFrame, raked: DataFrame, targets: DataFrame | None = None, keep: float = KEEP, flatten: float = FLATTEN) -> DataFrame:
    """dim, value, target, goal, reached: shares of the kept tokens asked for, possible and expected."""
    all_rows = Window.partitionBy()
    parts = []
    for d in DIMS:
        c = f"mix_{d}"
        got = raked.groupBy(c).agg(F.sum("weight").alias("w"))
        one = goals(cells, d, targets, keep, flatten).join(got, c)
        parts.append(one.select(F.lit(d).alias("dim"), F.col(c).alias("value"), F.col("share").alias("target"),
                                (F.col(f"goal_{d}") / F.sum(f"goal_{d}").over(all_rows)).alias("goal"), (F.col("w") / F.sum("w").over(all_rows)).alias("reached")))
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def cells_of(rows: DataFrame) -> DataFrame:
    return rows.groupBy(*(f"mix_{d}" for d in DIMS)).agg(F.sum("mix_tokens").alias("mass"))


def mixed(documents: DataFrame, targets: DataFrame | None = None, keep: float = KEEP) -> DataFrame:
    """documents plus their cell columns, ``mix_prob`` and ``mix_kept``."""
    rows = with_cells(documents)
    cols = [f"mix_{d}" for d in DIMS]
    cells = common.written(cells_of(rows), "mix_cells")
    raked = rake(cells, targets, keep)
    probs = common.written(raked.select(*cols, F.least(F.lit(1.0), F.col("weight") / F.col("mass")).alias("mix_prob")), "mix_probs")
    common.forget(cells)
    if probs.count() <= BROADCAST_CELLS:
        probs = F.broadcast(probs)
    out = rows.join(probs, cols, "left").withColumn("mix_prob", F.coalesce("mix_prob", F.lit(1.0)))
    return out.withColumn("mix_kept", F.col("mix_u") < F.col("mix_prob"))


def mixing_report(documents: DataFrame) -> DataFrame:
    """doc_id, topic, n_tokens, prob (6 decimals), kept for every document."""
    return mixed(documents).select("doc_id", F.col("mix_topic").alias("topic"), F.col("mix_tokens").alias("n_tokens"), F.round("mix_prob", 6).alias("prob"), F.col("mix_kept").alias("kept"))


def mix(documents: DataFrame) -> DataFrame:
    """The sampled documents, columns as they were."""
    clash = {n: f"input_{n}" for n in documents.columns if n.lower().startswith("mix_")}
    out = mixed(documents.withColumnsRenamed(clash)).where("mix_kept")
    return out.select(*(F.col(clash.get(n, n)).alias(n) for n in documents.columns))


def oracle() -> str:
    """DuckDB SQL of ``mixing_report``: the sweeps are unrolled."""
    ctes = [r"""d0 as (select doc_id, coalesce(source, '') source, coalesce(lang, '') lang, coalesce(text, '') text,
      cast(len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '')) as bigint) n_tokens from documents),
    d as (select doc_id, source, lang, n_tokens, case when n_tokens < 50 then 'brief' when (length(text) - length(translate(text, '0123456789', ''))) * 20 > length(text) then 'numeric' when n_tokens >= 1000 then 'long' else 'prose' end topic,
      (cast(('0x' || substr(md5('mix:' || coalesce(cast(doc_id as varchar), '')), 1, 8)) as bigint) + 0.5) / 4294967296.0::double u from d0),
    cells as (select source, lang, topic, cast(sum(n_tokens) as double) mass from d group by all having sum(n_tokens) > 0)"""]
    for d in DIMS:
        ctes.append(f"m_{d} as (select {d}, sum(mass) m, pow(sum(mass), {FLATTEN}) s from cells group by 1)")
        ctes.append(f"o_{d} as (select *, ({KEEP} * sum(m) over () - coalesce(sum(m) over o, 0)) / (sum(s) over () - coalesce(sum(s) over o, 0)) scale, row_number() over (order by s / m desc, {d}) pos"
                    f" from m_{d} window o as (order by s / m desc, {d} rows between unbounded preceding and 1 preceding))")
        ctes.append(f"g_{d} as (select {d}, least(m, coalesce((select arg_min(scale, pos) from o_{d} where scale * s <= m and scale >= 0) * s, m)) goal from o_{d})")
    last = "cells0"
    ctes.append("cells0 as (select *, mass weight from cells)")
    for n in range(SWEEPS):
        for d in DIMS:
            new = f"c_{n}_{d}"
            ctes.append(f"{new} as materialized (select c.source, c.lang, c.topic, c.mass, least(c.mass, c.weight * g.goal / sum(c.weight) over (partition by c.{d})) weight from {last} c join g_{d} g on c.{d} = g.{d})")
            last = new
    ctes.append(f"p as (select source, lang, topic, least(1.0, weight / mass) prob from {last})")
    return "with " + ",\n".join(ctes) + "\nselect doc_id, topic, n_tokens, round(coalesce(prob, 1.0), 6) prob, u < coalesce(prob, 1.0) kept from d left join p using (source, lang, topic)"
