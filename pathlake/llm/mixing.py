"""Mixing sources to target weights by pivotal dependent rounding.

Every document of a source wants the same fractional number of copies, target / source size. Its whole
part is taken; what is left over is rounded in pairs: mass moves at random between a document and the
smaller ones of its bucket, weighted by size so that the expected words never change, until one side
is integral. Each bucket leaves at most one residual; residuals are combined level by level in a
distributed reduction tree, and only the last of a source, as a rule a small document, is rounded
alone, to the nearer number. So a source's words miss its target by at most half that document.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathlake.llm.common import materialise

WORD = r"[^\x20\x09-\x0D]+"
BUCKET_ROWS = 512
FAN_IN = 512
BROADCAST_SOURCES = 10_000  # more sources than that are joined by a shuffle
TINY = 1e-9


def word_count(c: F.Column) -> F.Column:
    return F.regexp_count(F.coalesce(c, F.lit("")), F.lit(WORD)).cast("long")


def ranked(df: DataFrame, order: Sequence[F.Column], name: str) -> DataFrame:
    """Adds a 0-based rank over all rows: rows are ranged, numbered in each range and shifted by the rows before it."""
    ranges = materialise(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranges")
    counts = {r["_range"]: r["count"] for r in ranges.groupBy("_range").count().collect()}  # a number for each partition
    before, shift = 0, []
    for k in sorted(counts):
        shift.append((k, before))
        before += counts[k]
    shifts = df.sparkSession.createDataFrame(shift, "_range int, _shift long")
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*order)) - 1
    return ranges.join(F.broadcast(shifts), "_range").withColumn(name, inside + F.col("_shift")).drop("_range", "_shift")


def source_targets(sizes: DataFrame, weights: Sequence[float] = (1, 2, 3), max_copies: int = 3) -> DataFrame:
    """(source, n_docs, source_size, target) from rows of (source, size).

    Sources in code-point order, null last, take the weights in turn and share the total of all sizes
    by weight. A target stops at max_copies times its source's size; what is cut off goes to the others
    by weight until no target is above. That fixed point is a water level: target = min(cap, level * weight),
    found from two sums over the sources in each round.
    """
    totals = materialise(sizes.groupBy("source").agg(F.count(F.lit(1)).alias("n_docs"), F.sum("size").alias("source_size")), "sources")
    turn = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.col("_rank"), F.lit(len(weights))) + 1).cast("int"))
    rows = ranked(totals, [F.asc_nulls_last("source")], "_rank").withColumn("_weight", turn).withColumn("_cap", F.col("source_size") * float(max_copies)).drop("_rank")
    rows = materialise(rows, "source-weights")
    whole, weight = rows.agg(F.sum("source_size"), F.sum("_weight")).first()
    level = whole / weight if weight else 0.0
    while weight:
        full = F.col("_cap") <= level * F.col("_weight")
        capped, open_weight = rows.agg(F.sum(F.when(full, F.col("_cap"))), F.sum(F.when(~full, F.col("_weight")))).first()
        raised = (whole - (capped or 0.0)) / open_weight if open_weight else level
        if raised <= level:
            break
        level = raised
    return rows.withColumn("target", F.least("_cap", F.lit(level) * F.col("_weight"))).drop("_cap", "_weight")


def round_bucket(items: list[tuple[int, float, float]]) -> list[float]:
    """Pivotal rounding of (size, p, u) items sorted by falling size; at most one p of the result is fractional
    unless the smaller documents of the bucket together cannot settle a large one.

    Each document in turn is paired with the next smaller one, or with as many of them as it takes to
    settle it whichever way the mass goes. Mass is weighted by size, so the expected words stay as they
    are, and partners share it by size * min(p, 1 - p) both ways, so every document keeps its expected
    p. A transfer ends when the document or a partner is integral. Large documents are settled first and
    only touch their neighbours, so what stays fractional in the end is small.
    """
    ps = [p for _, p, _ in items]
    snap = lambda x: 0.0 if x < TINY else 1.0 if x > 1 - TINY else x
    for k, (size, _, u) in enumerate(items):
        while 0 < ps[k] < 1:
            p, shares, pool = ps[k], {}, 0.0
            for j in range(k + 1, len(items)):
                if pool >= size * max(p, 1 - p):
                    break
                if 0 < ps[j] < 1:
                    shares[j] = min(ps[j], 1 - ps[j])
                    pool += items[j][0] * shares[j]
            if not shares:
                break
            up = min(size * (1 - p), pool * min(ps[j] / m for j, m in shares.items()))
            down = min(size * p, pool * min((1 - ps[j]) / m for j, m in shares.items()))
            move = up if u * (up + down) < down else -down
            u = u * 7919 % 1.0  # the next transfer of the same document draws on other digits
            ps[k] = snap(p + move / size)
            for j, m in shares.items():
                ps[j] = snap(ps[j] - m * move / pool)
    return ps


COLUMNS = "source string, bucket long, doc_id long, size long, whole long, p double, u double"
NAMES = [x.split()[0] for x in COLUMNS.split(", ")]


def _reduce_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rounds each bucket of rows sorted by source, bucket and falling size; a bucket has about BUCKET_ROWS rows."""
    kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]
    rows = (row for b in batches for row in zip(*(c.to_pylist() for c in b.columns), strict=True))
    for _, group in groupby(rows, key=lambda r: r[:2]):
        own = list(group)
        rounded = round_bucket([(r[3], r[5], r[6]) for r in own])
        columns = [list(c) for c in zip(*own, strict=True)]
        columns[5] = rounded
        yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)], names=NAMES)


def copies(docs: DataFrame, weights: Sequence[float] = (1, 2, 3), max_copies: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies, taken): one row for each row of docs.

    Size is the number of [^\\x20\\x09-\\x0D]+ in the text, 0 for null. Rows of size 0 take no copies. The
    same rows and seed give the same copies, whatever the partitioning; rows that repeat id and size
    are interchangeable. No rows give no rows.
    """
    sizes = materialise(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "source", word_count(F.col("text")).alias("size")), "sizes")
    targets = materialise(source_targets(sizes, weights, max_copies), "targets")
    few = targets.count() <= BROADCAST_SOURCES
    same = sizes["source"].eqNullSafe(targets["source"])
    rows = sizes.join(F.broadcast(targets) if few else targets, same, "left").drop(targets["source"])
    want = F.when(F.col("size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    near = F.when(F.abs(want - F.round(want)) < TINY, F.round(want)).otherwise(want)
    random = lambda tag: F.xxhash64(F.lit(seed), F.lit(tag), "doc_id", "size")
    rows = rows.withColumns({
        "bucket": F.pmod(random("bucket"), F.ceil(F.col("n_docs") / BUCKET_ROWS)),
        "whole": F.floor(near).cast("long"),
        "p": near - F.floor(near),
    })

    def level(df: DataFrame, depth: int) -> DataFrame:
        own = df.withColumn("u", F.pmod(random(f"step {depth}"), F.lit(1 << 52)) / float(1 << 52)).select(*NAMES)
        dealt = own.repartition("source", "bucket")
        ordered = dealt.sortWithinPartitions("source", "bucket", F.desc("size"), "u", "doc_id")
        return materialise(ordered.mapInArrow(_reduce_buckets, COLUMNS), "rounded")

    largest = targets.agg(F.max("n_docs")).first()[0] or 0
    buckets = -(-largest // BUCKET_ROWS)
    open_row, done = (F.col("p") > 0) & (F.col("p") < 1) & (F.col("size") > 0), []
    current, depth = level(rows, 0), 0
    while buckets > 1:
        done.append(current.where(~open_row))
        depth += 1
        current = level(current.where(open_row).withColumn("bucket", F.floor(F.col("bucket") / FAN_IN)), depth)
        buckets = -(-buckets // FAN_IN)
    last = current.withColumn("p", F.when(open_row, F.when(F.col("p") >= 0.5, 1.0).otherwise(0.0)).otherwise(F.col("p")))
    rounded = reduce(DataFrame.unionByName, done, last).withColumn("copies", F.col("whole") + F.col("p").cast("long"))
    small = targets.select("source", "source_size", "target")
    out = rounded.join(F.broadcast(small) if few else small, rounded["source"].eqNullSafe(small["source"]), "left").drop(small["source"])
    return out.select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def mix(docs: DataFrame, weights: Sequence[float] = (1, 2, 3), max_copies: int = 3, seed: int = 42) -> DataFrame:
    """The mixed documents: all input columns, each row as often as it is copied, possibly never.

    Rows that repeat an id are told apart by the order of their texts.
    """
    plan = copies(docs, weights, max_copies, seed).where("copies > 0")
    nth = lambda *order: F.row_number().over(Window.partitionBy("doc_id").orderBy(*order))
    plan = plan.select(F.col("doc_id").alias("__mix_id"), nth(F.desc("size"), F.desc("copies")).alias("__mix_nth"), F.sequence(F.lit(1), F.col("copies")).alias("__mix_copies"))
    rows = docs.withColumn("__nth", nth(F.desc(word_count(F.col("text"))), "text"))
    chosen = rows.join(plan, rows["doc_id"].eqNullSafe(plan["__mix_id"]) & (rows["__nth"] == plan["__mix_nth"]))
    return chosen.withColumn("__copy", F.explode("__mix_copies")).drop("__copy", "__mix_copies", "__mix_id", "__mix_nth", "__nth")
