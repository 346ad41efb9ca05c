"""Mixing sources to target weights by capped water-filling.

Every source wants its weight's share of the mix and may give at most ``max_epochs`` times its size. Sources over that cap
are clamped and the excess goes to the others by weight until none is above: with sources ordered by cap over weight, the
common level is the largest of (budget - caps before) / (weights from here on), one window over the table of sources.

A target is met by whole repetitions of every document and one fractional repetition: documents in the order of a seeded
digest up to the wanted words, then up to two more that fit the gap. The cut is found by digest prefix, so that only sums
of 4096 buckets a level meet in one place and never the rows of a source; what joins the documents is one row a source.

Defined results: a null text has size 0; a null source is one source, the last; rows with the same id and text share a
digest and are taken alike; a source of size 0 has target 0; an empty table gives an empty table; all columns, whatever their
names, are carried along (new names of ``mix``: size, source_size, target, times, or size_2 and so on).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, materialise, whole_text

FILLS = 2
#: Sources whose plan may be broadcast, of some 200 bytes each.
BROADCAST_SOURCES = 100_000


def small(by_source: DataFrame) -> DataFrame:
    """A row a source: broadcast where their number allows it, else joined by a shuffle that can be split."""
    return F.broadcast(by_source) if by_source.count() <= BROADCAST_SOURCES else by_source


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit("[^ \\t-\\r]+")).cast("long")


def targets(sizes: DataFrame, weights: Sequence[float], share: float, max_epochs: float) -> DataFrame:
    """sizes(source, source_size) with cap, weight and target added."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    a = sizes.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(max_epochs)))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before, here_on = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    b = a.withColumn("budget", F.sum("source_size").over(everything) * F.lit(float(share)))
    c = b.withColumn("level", (F.col("budget") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(here_on))
    return c.withColumn("target", F.least("cap", F.max("level").over(everything) * F.col("weight"))).drop("budget", "level")


def _narrow(light: DataFrame, state: DataFrame, length: int, known: int) -> DataFrame:
    """state(source, want, prefix, held) with the prefix of the boundary bucket lengthened from ``known`` to ``length``."""
    inside = light.join(state, light["source"].eqNullSafe(state["source"]) & (F.substring(light["key"], 1, known) == state["prefix"] if known else F.lit(True)), "inner")
    sums = inside.groupBy(state["source"].alias("source"), F.substring("key", 1, length).alias("prefix")).agg(F.sum("size").alias("s"), F.first("want").alias("want"), F.first("held").alias("held"))
    order = Window.partitionBy("source").orderBy("prefix")
    cum = sums.withColumn("held", F.col("held") + F.coalesce(F.sum("s").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    fits = cum.where(F.col("held") <= F.col("want"))
    return fits.groupBy("source").agg(F.max(F.struct("prefix", "held", "want", "s")).alias("b")).select("source", "b.prefix", "b.held", "b.want", "b.s")


def plan(light: DataFrame, weights: Sequence[float], share: float, max_epochs: float) -> DataFrame:
    """One row a source: source_size, target, whole, cut (last digest of the fractional repetition) and extra digests."""
    sizes = light.groupBy("source").agg(F.sum("size").alias("source_size"))
    wanted = targets(sizes, weights, share, max_epochs).withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    goals = materialise(wanted.withColumn("want", F.col("target") - F.col("whole") * F.col("source_size")).select("source", "source_size", "target", "whole", "want"), "goals")
    state = goals.select("source", "want", F.lit("").alias("prefix"), F.lit(0).cast("long").alias("held"))
    for known, length in ((0, 3), (3, 6), (6, 32)):
        state = _narrow(light, state, length, known).select("source", "want", "prefix", "held", "s")
        if length < 32:
            state = state.drop("s")
    # The last bucket is one digest: it is in if it fits.
    fits = F.col("held") + F.col("s") <= F.col("want")
    gap = F.col("want") - F.col("held") - F.when(fits, F.col("s")).otherwise(F.lit(0))
    state = materialise(state.select("source", F.col("prefix").alias("cut"), fits.alias("cut_in"), gap.alias("gap")), "cut")
    for k in range(FILLS):
        taken = [F.col(f"fill{i}") for i in range(k)]
        near = light.join(state, light["source"].eqNullSafe(state["source"])).where((F.col("key") >= F.col("cut")) & ~((F.col("key") == F.col("cut")) & F.col("cut_in")) & (F.col("size") > 0) & (F.col("size") <= F.col("gap")))
        for t in taken:
            near = near.where(F.col("key") != t)
        best = near.groupBy(state["source"].alias("s")).agg(F.min(F.struct((-F.col("size")).alias("neg"), "key")).alias("b"))
        joined = state.join(best, state["source"].eqNullSafe(best["s"]), "left")
        state = joined.select(state["source"], "cut", "cut_in", (F.col("gap") + F.coalesce(F.col("b.neg"), F.lit(0))).alias("gap"), *[f"fill{i}" for i in range(k)], F.coalesce(F.col("b.key"), F.lit("")).alias(f"fill{k}"))
        state = materialise(state, f"fill{k}")
    joined = goals.join(state, goals["source"].eqNullSafe(state["source"]), "left")
    return materialise(joined.select(goals["source"].alias("plan_source"), "source_size", "target", "whole", "cut", "cut_in", *[f"fill{i}" for i in range(FILLS)]), "mix")


def _mixed(docs: DataFrame, weights: Sequence[float], share: float, max_epochs: float, seed: int) -> DataFrame:
    """The columns of ``docs`` as c0, c1 and so on, and size, source_size, target and times."""
    names = [f"c{i}" for i in range(len(docs.columns))]
    of = {c: F.col(names[i]) for i, c in enumerate(docs.columns)}
    bare, text, source = docs.toDF(*names), whole_text(of["text"]), of["source"]
    key = F.md5(F.concat_ws("\x1f", F.lit(str(seed)), F.coalesce(of["doc_id"].cast("string"), F.lit("")), text))
    keyed = bare.select(*names, word_count(text).alias("size"), key.alias("key"))
    light = materialise(keyed.select(source.alias("source"), "size", "key"), "light")
    chosen = plan(light, weights, share, max_epochs)
    extra = (F.col("key") < F.col("cut")) | ((F.col("key") == F.col("cut")) & F.col("cut_in"))
    for i in range(FILLS):
        extra |= F.col("key") == F.col(f"fill{i}")
    times = F.col("whole") + F.when(F.coalesce(extra, F.lit(False)), 1).otherwise(0)
    return keyed.join(small(chosen), source.eqNullSafe(F.col("plan_source"))).select(*names, "size", "source_size", "target", times.cast("long").alias("times"))


def mix(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, max_epochs: float = 2.0, seed: int = 17) -> DataFrame:
    """``docs`` with size, source_size, target and times (how often the mix takes the document) added."""
    return _mixed(docs, weights, share, max_epochs, seed).toDF(*docs.columns, *fresh(docs.columns, "size", "source_size", "target", "times"))


def report(docs: DataFrame) -> DataFrame:
    mixed = mix(docs.select("doc_id", "text", "source"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("times")).alias("taken"))


def sample(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), share: float = 1.5, max_epochs: float = 2.0, seed: int = 17) -> DataFrame:
    """The mixed corpus: every document as often as the mix takes it, with the columns of ``docs``."""
    mixed = _mixed(docs, weights, share, max_epochs, seed)
    copies = mixed.withColumn("copy", F.explode(F.expr("CASE WHEN times > 0 THEN sequence(1L, times) ELSE array() END")))
    return copies.select(*mixed.columns[: len(docs.columns)]).toDF(*docs.columns)


ORACLE = """
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size,
    md5(concat_ws(chr(31), '17', coalesce(CAST(doc_id AS VARCHAR), ''), coalesce(text, ''))) AS key FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight, source_size * 2.0::DOUBLE AS cap FROM s),
l AS (SELECT *, ((SELECT sum(source_size) FROM s) * 1.5::DOUBLE - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
    / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
g AS (SELECT source, source_size, least(cap, (SELECT max(level) FROM l) * weight) AS target FROM l),
h AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM g),
c AS (SELECT d.*, h.source_size, h.target, h.whole, h.target - h.whole * h.source_size AS want, sum(size) OVER (PARTITION BY d.source ORDER BY key RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS cum
    FROM d JOIN h ON d.source IS NOT DISTINCT FROM h.source),
c2 AS (SELECT *, cum <= want AS inside, want - coalesce(max(CASE WHEN cum <= want THEN cum END) OVER (PARTITION BY source), 0) AS gap FROM c),
f1 AS (SELECT source, arg_min(key, struct_pack(a := -size, b := key)) AS k1, max(size) AS s1 FROM c2 WHERE NOT inside AND size > 0 AND size <= gap GROUP BY source),
c3 AS (SELECT c2.*, k1, gap - coalesce(s1, 0) AS gap2 FROM c2 LEFT JOIN f1 ON c2.source IS NOT DISTINCT FROM f1.source),
f2 AS (SELECT source, arg_min(key, struct_pack(a := -size, b := key)) AS k2 FROM c3 WHERE NOT inside AND key IS DISTINCT FROM k1 AND size > 0 AND size <= gap2 GROUP BY source)
SELECT doc_id, size, source_size, target, CAST(size * (whole + CASE WHEN inside OR coalesce(key = k1, false) OR coalesce(key = k2, false) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM c3 LEFT JOIN f2 ON c3.source IS NOT DISTINCT FROM f2.source
"""
