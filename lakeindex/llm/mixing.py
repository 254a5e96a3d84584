"""Mixing sources to target weights by weighted fair queueing."""

from __future__ import annotations

import math
from collections.abc import Sequence
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.llm.common import WHITE_WORD, cut

#: Ranges of virtual time into which the queue of all sources is sorted.
RANGES = 4096


def word_count(c: Column) -> Column:
    return F.coalesce(F.regexp_count(c, F.lit(WHITE_WORD)), F.lit(0)).cast("long")


def targets(sizes: Sequence[int], weights: Sequence[int], share: float, repeats: int) -> list[float]:
    """Words of each source: ``share`` of all, by weight; a source stops at ``repeats`` times its size, the excess goes to the others by weight.

    This closed form is what tests hold the queue against; the mix itself does not use it.
    """
    budget, capped, open_weight = share * sum(sizes), 0, sum(weights)
    out: list[float] = [0.0] * len(sizes)
    order = sorted(range(len(sizes)), key=lambda i: (repeats * sizes[i] / weights[i], i))
    for k, i in enumerate(order):
        level = (budget - capped) / open_weight
        if repeats * sizes[i] > weights[i] * level:
            for j in order[k:]:
                out[j] = weights[j] * level
            break
        out[i] = float(repeats * sizes[i])
        capped += repeats * sizes[i]
        open_weight -= weights[i]
    return out


def _local(spark: SparkSession, rows: list[tuple], **types: pa.DataType) -> DataFrame:
    """Rows of the driver as a table that no Python worker has to make."""
    columns = zip(*rows, strict=True) if rows else [()] * len(types)
    return spark.createDataFrame(pa.table({name: pa.array(list(c), t) for c, (name, t) in zip(columns, types.items(), strict=True)}))


def _placed(docs: DataFrame, weights: Sequence[int], seed: str, key: Column) -> tuple[DataFrame, list[tuple[int, int]]]:
    """Each row's place in its source's queue (``start``: the source's words before it), and the words and weights of the sources.

    No source is gathered: running sums go over ranges of the hash, whose totals are summed first. ``step`` is what a
    word adds to the virtual time of its source, in units that keep all times whole.
    """
    spark = docs.sparkSession
    order = F.md5(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = cut(docs.select("doc_id", F.col("source").cast("string").alias("source"), word_count(F.col("text").cast("string")).alias("size"), order.alias("h"), key.alias("key")))
    totals = sorted(((r["source"], r["n"]) for r in rows.groupBy("source").agg(F.sum("size").alias("n")).collect()), key=lambda x: (x[0] is None, x[0] or ""))
    weigh = [weights[i % len(weights)] for i in range(len(totals))]
    unit = math.lcm(*weights)
    plan = _local(spark, [(s, i, n, w, unit // w) for i, ((s, n), w) in enumerate(zip(totals, weigh, strict=True))], s=pa.string(), k=pa.int32(), source_size=pa.int64(), weight=pa.int32(), step=pa.int64())
    rows = rows.join(F.broadcast(plan), F.col("source").eqNullSafe(F.col("s"))).select("doc_id", "size", "h", "key", "k", "source_size", "weight", "step", F.substring("h", 1, 3).alias("range"))
    before = rows.groupBy("k", "range").agg(F.sum("size").alias("n")).select(F.col("k").alias("k2"), F.col("range").alias("range2"), (F.sum("n").over(Window.partitionBy("k").orderBy("range")) - F.col("n")).alias("before"))
    inside = F.sum("size").over(Window.partitionBy("k", "range").orderBy("h", "doc_id", "size", "key").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    placed = rows.withColumn("inside", inside).join(before, (F.col("k") == F.col("k2")) & (F.col("range") == F.col("range2"))).withColumn("start", F.col("before") + F.col("inside"))
    return cut(placed.select("doc_id", "size", "key", "k", "source_size", "weight", "step", "start")), [(n, w) for (_, n), w in zip(totals, weigh, strict=True)]


def _queue(placed: DataFrame, repeats: int) -> DataFrame:
    """The copies with words, each with the virtual times at which its service would begin and finish."""
    each = placed.where("size > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("copy"))
    each = each.withColumn("begin", (F.col("start") + F.col("copy") * F.col("source_size")) * F.col("step"))
    return each.withColumn("finish", F.col("begin") + F.col("size") * F.col("step"))


def _width(sources: list[tuple[int, int]], unit: int, repeats: int) -> int:
    """Virtual time that one of ``RANGES`` ranges of the queue lasts."""
    return max((repeats * n * (unit // w) for n, w in sources), default=0) // RANGES + 1


def _budget_time(queue: DataFrame, goal: Fraction, width: int) -> Fraction | None:
    """The virtual time at which the queue has served ``goal`` (words times units); None where it ends before.

    A copy adds its weight to the rate of service when it begins and takes it away when it finishes. These turns of
    all sources are dealt to ranges of virtual time; prefix sums over the ranges, then over the turns of the one range in
    which the budget ends, give the service up to every turn. One row a range comes to the driver.
    """
    turns = queue.select(F.explode(F.array(F.struct(F.col("begin").alias("at"), "weight"), F.struct(F.col("finish").alias("at"), (-F.col("weight")).alias("weight")))).alias("e")).select("e.*")
    turns = turns.withColumn("range", F.expr(f"at div {width}L")).withColumn("late", F.col("at") - F.col("range") * width)
    sums = turns.groupBy("range").agg(F.sum("weight").alias("rate"), F.sum(F.col("weight") * F.col("late")).alias("lag")).collect()
    rate, lag = 0, 0
    for r in sorted(sums, key=lambda r: r["range"]):
        low = r["range"] * width
        served = low * rate - lag
        if served + width * (rate + r["rate"]) - r["lag"] > goal:
            break
        rate, lag = rate + r["rate"], lag + r["lag"] + low * r["rate"]
    else:
        return None
    so_far = Window.partitionBy("range").orderBy("late")
    here = turns.where(F.col("range") == r["range"]).select("late", (F.sum("weight").over(so_far) + rate).alias("rate"), F.sum(F.col("weight") * F.col("late")).over(so_far).alias("lag"))
    last = here.where(F.col("late") * F.col("rate") - F.col("lag") <= math.floor(goal) - served).orderBy(F.desc("late")).first()
    if last is None:  # the budget ends before the range's first turn
        return (goal + lag) / rate
    return low + (goal - served + last["lag"]) / last["rate"]


def mix(docs: DataFrame, weights: Sequence[int] = (5, 2, 1), share: float = 1.5, repeats: int = 2, seed: str = "mix") -> DataFrame:
    """What a mix takes of each document (``doc_id``, ``text``, ``source``; other columns are ignored).

    Sources in code point order, a null one last, weigh ``weights`` in turn. Each source's documents are shuffled by a
    hash of their ids and queued, ``repeats`` times over; a document's virtual finish time is the source's words up to
    and with it over the source's weight. The queue of all sources is sorted into ranges of virtual time and cut where its
    prefix sums reach the budget of ``share`` times all words. Copies that finish by then are taken whole; at that
    moment a source in service has its current document served in part, so its words reach its ``target``, the words
    the cut leaves it. Returns a row for each row: ``doc_id, size, source_size, target, taken`` and ``start`` (the
    source's words before the document) with ``weight``; ``(start + size) / weight`` is the first finish time, and each
    repeat's is ``source_size / weight`` later. A null text or one without words has size 0 and nothing is taken. Rows with
    equal hashes follow id and size, so reruns agree. Empty input gives no rows. One row a source comes to the driver.
    """
    unit = math.lcm(*weights)
    placed, sources = _placed(docs, weights, seed, F.lit(0).cast("long"))
    goal = Fraction(share) * sum(n for n, _ in sources) * unit
    end = _budget_time(_queue(placed, repeats), goal, _width(sources, unit, repeats))
    goals = [float(repeats * n) if end is None or repeats * n * (unit // w) <= end else w * float(end / unit) for n, w in sources]
    cuts = _local(docs.sparkSession, list(enumerate(goals)), k2=pa.int32(), target=pa.float64())
    placed = placed.join(F.broadcast(cuts), F.col("k") == F.col("k2"))
    taken = F.lit(0).cast("long")
    for c in range(repeats):
        taken = taken + F.greatest(F.lit(0), F.least("size", F.floor("target") - F.col("start") - c * F.col("source_size")))
    return placed.select("doc_id", "size", "source_size", "target", taken.cast("long").alias("taken"), "start", "weight")


def mixed_order(mixed: DataFrame, repeats: int = 2) -> DataFrame:
    """The mix itself: a row for each copy taken, sorted over the whole cluster by virtual finish time."""
    copy = F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("copy")
    each = mixed.select("*", copy).withColumn("words", F.greatest(F.lit(0), F.least("size", F.floor("target") - F.col("start") - F.col("copy") * F.col("source_size"))))
    each = each.withColumn("finish", (F.col("start") + F.col("size") + F.col("copy") * F.col("source_size")) / F.col("weight"))
    return each.where("words > 0").select("doc_id", "copy", "words", "finish").orderBy("finish", "doc_id", "copy")


def mixed_documents(docs: DataFrame, share: float, repeats: int = 2, weights: Sequence[int] = (5, 2, 1), seed: str = "mix") -> DataFrame:
    """The documents of the mix whole, with their own columns: one row a copy.

    The copies of all sources stand in order of virtual finish time, ties by source, but the first document with words of
    each source stands before all others, so that no source is emptied. The mix is this queue up to the budget: the copy
    in which the budget ends is taken where at least half of it is within. So its words differ from the budget by half
    a document at most, unless the first documents alone exceed it. Prefix sums go over ranges of finish times, one row
    of each comes to the driver, and only the range in which the budget ends is sorted inside. Documents without words
    are not taken. Rows alike in id, source and text are told apart by their other columns.
    """
    unit = math.lcm(*weights)
    named = docs.withColumn("_key", F.xxhash64(F.col("doc_id"), F.col("source").cast("string"), F.col("text").cast("string")))
    placed, sources = _placed(named, weights, seed, F.col("_key"))
    budget = Fraction(share) * sum(n for n, _ in sources)
    span = F.when(F.col("begin") == 0, F.lit(-1).cast("long")).otherwise(F.expr(f"finish div {_width(sources, unit, repeats)}L"))
    queue = _queue(placed, repeats).withColumn("range", span)
    last, before = RANGES, 0
    for r in sorted(queue.groupBy("range").agg(F.sum("size").alias("n")).collect(), key=lambda r: r["range"]):
        if before + r["n"] > budget:
            last = r["range"]
            break
        before += r["n"]
    through = F.sum("size").over(Window.partitionBy("range").orderBy("finish", "k").rowsBetween(Window.unboundedPreceding, 0))
    edge = queue.where(F.col("range") == last).withColumn("through", through).where((F.col("begin") == 0) | (2 * F.col("through") - F.col("size") <= math.floor(2 * (budget - before))))
    taken = queue.where((F.col("range") < last) | (F.col("range") == -1) & (F.lit(last) != -1)).select("key", "k", "start").unionByName(edge.select("key", "k", "start"))
    copies = taken.groupBy("key", "k", "start").agg(F.count("*").cast("int").alias("n")).groupBy(F.col("key").alias("_row")).agg(F.sort_array(F.collect_list("n"), False).alias("_copies"))
    joined = named.join(copies, F.col("_key") == F.col("_row"))
    others = [F.col(f"`{c}`") for c in docs.columns if c not in ("source", "text")]
    nth = F.row_number().over(Window.partitionBy("_key").orderBy(F.to_json(F.struct(*others))))
    joined = joined.withColumn("_n", F.get("_copies", nth - 1)).where("_n > 0")
    return joined.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_n")))).select(*docs.columns)
