"""Mixing sources to target weights by a time-varying curriculum, native.

Each source has a weight schedule over training time 0..1, piecewise constant. Its
integral over the run is the source's weight, which gives its part of the tokens,
capped at a number of epochs of the source with the excess reshared by weight; around a
time the sources come in proportion to their schedules there. The default curriculum
starts broad and ends on the heavy sources: weights 1, 2, 3 by turns, as 1.5, 2, 2.5 in
the first half and 0.5, 2, 3.5 in the second. A document copy sits in
its source's queue behind the tokens before it; inverting the source's cumulative
demand at that point gives the copy's training position, and the mix is the copies
with positions below 1, range-sorted by position.

Queues are in order of md5(doc_id), so reruns agree. Running sums go in two steps,
over chunks of the key space and inside chunks, so one source with most of the
rows spreads over as many tasks as it has chunks. Only one row per source meets in
one task; the number of sources is the number of mixture components.

Cases: null or empty texts have size 0 and are never taken; sources without words
have target 0; a null source is a source of its own, last in order; repeated rows
are separate documents next to each other; columns of docs stay as they are, whatever
their names; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .textcols import word_count
from .workspace import Workspace

MAX_EPOCHS = 3
PHASES = [0.5, 1.0]


def curriculum(rank: Column) -> Column:
    """Integrals 1, 2, 3, repeating, by the source's rank from 0; a weight for each of
    PHASES."""
    turn = (rank % 3).cast("double")
    return F.array(F.lit(1.5) + turn * 0.5, F.lit(0.5) + turn * 1.5)


def fresh(name: str, columns: list[str]) -> str:
    """The name, lengthened until no column has it."""
    while name.lower() in {c.lower() for c in columns}:
        name = f"mix_{name}"
    return name


def source_targets(sources: DataFrame, phases: list[float], weights=curriculum, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """sources (skey, source, source_size) -> with target and the source's own
    cumulative demand curve (fractions at the phase ends)."""
    ends, starts = phases, [0.0, *phases[:-1]]
    ranked = sources.withColumn("rank", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1).withColumn("w", weights(F.col("rank")))
    everyone = Window.partitionBy(F.lit(0))
    share = ranked.withColumn("part", F.array(*[F.col("w")[i] * F.lit(e - b) for i, (b, e) in enumerate(zip(starts, ends, strict=True))]))
    share = share.withColumn("weight", F.aggregate("part", F.lit(0.0), lambda a, x: a + x)).withColumn("cap", (F.col("source_size") * max_epochs).cast("double"))
    by_fill = Window.partitionBy(F.lit(0)).orderBy(F.col("cap") / F.col("weight"), "rank")
    filled = (
        share.withColumn("total", F.sum("source_size").over(everyone).cast("double"))
        .withColumn("capped_before", F.coalesce(F.sum("cap").over(by_fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("weight_left", F.sum("weight").over(by_fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("scale", (F.col("total") - F.col("capped_before")) / F.col("weight_left"))
        .withColumn("open", F.col("scale") * F.col("weight") <= F.col("cap"))
        .withColumn("level", F.min(F.when(F.col("open"), F.struct(F.col("cap") / F.col("weight"), F.col("rank"), F.col("scale")))).over(everyone)["scale"])
    )
    target = F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("weight"), F.col("cap")))
    curve = F.transform(F.sequence(F.lit(1), F.lit(len(phases))), lambda i: F.aggregate(F.slice("part", 1, i), F.lit(0.0), lambda a, x: a + x) / F.col("weight"))
    return filled.select("skey", "source_size", target.alias("target"), curve.alias("curve"))


def _position(fraction: Column, phases: list[float]) -> Column:
    """Inverts a source's cumulative demand curve at a fraction of its demand."""
    out = F.lit(None).cast("double")
    for i in reversed(range(len(phases))):
        t0, f0 = (phases[i - 1], F.col("curve")[i - 1]) if i else (0.0, F.lit(0.0))
        inside = F.lit(t0) + (fraction - f0) / F.nullif(F.col("curve")[i] - f0, F.lit(0.0)) * F.lit(phases[i] - t0)
        out = F.when(fraction < F.col("curve")[i], inside).otherwise(out)
    return out


def mixed(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", source_col: str = "source", phases: list[float] | None = None, weights=curriculum, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """One row per row of docs: doc_id, skey, okey, size, source_size, target,
    copies, taken, first_position, and before, the queue's words ahead of it.

    weights(rank) gives a source's weights, one for each phase; phases are the
    phases' ends in (0, 1], the last of them 1."""
    phases = phases or PHASES
    ws = Workspace(docs.sparkSession)
    source = F.col(source_col).cast("string")
    sized = ws.put(
        "sized",
        docs.select(
            F.col(id_col).cast("long").alias("doc_id"), source.alias("source"),
            F.when(source.isNull(), "n").otherwise(F.concat(F.lit("s"), source)).alias("skey"),
            word_count(F.col(text_col)).alias("size"), F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit(""))).alias("okey"),
        ),
    )
    sources = ws.put("sources", sized.groupBy("skey", "source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("rows")))
    most = sources.agg(F.max("rows")).first()[0] or 1
    digits = max(1, math.ceil(math.log(max(1, most), 16) / 2))  # about as many chunks as rows in each
    sized = sized.withColumn("chunk", F.substring("okey", 1, digits))
    in_order = Window.partitionBy("skey").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    chunks = sized.groupBy("skey", "chunk").agg(F.sum("size").alias("words")).select("skey", "chunk", F.coalesce(F.sum("words").over(in_order), F.lit(0)).alias("offset"))
    targets = source_targets(sources, phases, weights, max_epochs)
    inside = Window.partitionBy("skey", "chunk").orderBy("okey", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    queued = (
        sized.withColumn("ahead", F.coalesce(F.sum("size").over(inside), F.lit(0)))
        .join(chunks, ["skey", "chunk"])
        .join(F.broadcast(targets), "skey")  # one row per mixture component
        .withColumn("before", F.col("offset") + F.col("ahead"))
    )
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0))
    middle = F.col("before") + F.col("size") / F.lit(2.0)
    rest = F.col("target") - F.col("epochs") * F.col("source_size")
    first = _position(middle / F.nullif(F.col("target"), F.lit(0.0)), phases)
    copies = F.when(F.col("size") == 0, 0).otherwise(F.col("epochs") + F.when(middle <= rest, 1).otherwise(0)).cast("long")
    return queued.withColumn("epochs", epochs).withColumn("copies", copies).select(
        "doc_id", "source", "okey", "size", "source_size", "target", "curve", "before", "copies",
        (F.col("size") * F.col("copies")).alias("taken"),
        F.when(F.col("copies") > 0, F.least(F.coalesce(first, F.lit(1.0)), F.lit(1.0))).alias("first_position"),
    )


def training_order(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", source_col: str = "source", phases: list[float] | None = None, **kw) -> DataFrame:
    """The mix itself: all columns of docs for each copy taken, with copy (from 0) and
    position (mix_copy and mix_position if docs has such columns), range-sorted by
    position."""
    phases = phases or PHASES
    ws = Workspace(docs.sparkSession)
    plan = ws.put("plan", mixed(docs, text_col, id_col, source_col, phases, **kw))
    unique = plan.groupBy("doc_id").count().filter("count > 1 or doc_id is null").isEmpty()
    copies = plan.filter("copies > 0").select("doc_id", "size", "source", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)).alias("copy"), "before", "source_size", "target", "curve")
    middle = F.col("copy") * F.col("source_size") + F.col("before") + F.col("size") / F.lit(2.0)
    at, copy, position = (fresh(c, docs.columns) for c in ("_id", "copy", "position"))
    origin, length, twin = (fresh(c, docs.columns) for c in ("_source", "_size", "_twin"))
    placed = copies.select(
        F.col("doc_id").alias(at), F.col("size").alias(length), F.col("source").alias(origin), F.col("copy").alias(copy),
        F.coalesce(_position(middle / F.nullif(F.col("target"), F.lit(0.0)), phases), F.lit(1.0)).alias(position),
    )
    keyed = docs.withColumn(at, F.col(id_col).cast("long"))
    if unique:
        same = [F.col(f"d.{at}") == F.col(f"p.{at}")]
    else:  # rows that repeat an id (or have none) are numbered alike on both sides, so that each meets its own copies
        placed = placed.withColumn(twin, F.row_number().over(Window.partitionBy(at, origin, length, copy).orderBy(position)))
        keyed = keyed.withColumn(origin, F.col(source_col).cast("string")).withColumn(length, word_count(F.col(text_col)))
        keyed = keyed.withColumn(twin, F.row_number().over(Window.partitionBy(at, origin, length).orderBy(F.xxhash64(text_col))))
        same = [F.col(f"d.{c}").eqNullSafe(F.col(f"p.{c}")) for c in (at, origin, length, twin)]
    joined = keyed.alias("d").join(placed.alias("p"), same)
    out = joined.select(*[F.col(f"d.`{c}`") for c in docs.columns], F.col(f"p.{copy}"), F.col(f"p.{position}"))
    return out.repartitionByRange(F.col(position)).sortWithinPartitions(position, id_col)
