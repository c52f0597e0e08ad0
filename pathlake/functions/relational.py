"""Relational operators that users of path results need, each a DataFrame in and out."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

HINTS = {"hash": "shuffle_hash", "merge": "merge", "broadcast": "broadcast", "nl": "shuffle_replicate_nl"}


def join_on(left: DataFrame, right: DataFrame, keys: Sequence[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    """An equi-join; strategy asks for hash, merge, broadcast or nested loops, none leaves it to the adaptive planner."""
    return left.join(right.hint(HINTS[strategy]) if strategy else right, list(keys), how)


def loop_join(left: DataFrame, right: DataFrame, condition: Column, most: int = 10_000) -> DataFrame:
    """Pairs that meet any condition, by nested loops over a right side of at most `most` rows, which is checked and broadcast."""
    if right.limit(most + 1).count() > most:
        raise ValueError(f"the right side of a nested loop has more than {most} rows")
    return left.join(F.broadcast(right), condition)


def interval_join(left: DataFrame, right: DataFrame, keys: Sequence[str], left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of equal keys whose right time is within seconds after the left one: an equi-join on time buckets, then the exact test."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    bucket = lambda c: F.floor(micros(c) / (seconds * 1_000_000))
    a = left.withColumn("_bucket", F.explode(F.array(bucket(left_ts), bucket(left_ts) + 1)))
    b = right.withColumn("_bucket", bucket(right_ts))
    gap = micros(right_ts) - micros(left_ts)
    return a.join(b, [*keys, "_bucket"]).where((gap >= 0) & (gap <= seconds * 1_000_000)).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, values: Sequence[str]) -> DataFrame:
    """Each left row with the values of the latest right row of its key at or before its time: one sort of both sides, no pairs."""
    order = "_ts"
    a = left.withColumn(order, F.col(left_ts)).withColumn("_side", F.lit(1))
    for v in values:
        a = a.withColumn(v, F.lit(None).cast(right.schema[v].dataType))
    b = right.select(by, F.col(right_ts).alias(order), F.lit(0).alias("_side"), *values, F.struct(*values).alias("_found"))
    w = Window.partitionBy(by).orderBy(order, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.drop(*values).unionByName(b.drop(*values), allowMissingColumns=True)
    latest = F.last("_found", ignorenulls=True).over(w)
    return both.withColumn("_last", latest).where("_side = 1").select(*[F.col(c) for c in left.columns], *[F.col("_last")[v].alias(v) for v in values])


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 8) -> DataFrame:
    """An inner join whose left rows of a key are spread over salts; right rows are repeated for each salt."""
    a = left.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "_salt"]).drop("_salt")


def top_neighbours(edges: DataFrame, n: int, weight: str = "weight") -> DataFrame:
    """The n heaviest edges of every source; ties to the least target."""
    return edges.withColumn("rank", F.row_number().over(Window.partitionBy("src").orderBy(F.desc(weight), "dst"))).where(F.col("rank") <= n)


def degree_hist(edges: DataFrame, end: str = "src") -> DataFrame:
    """(degree, nodes)."""
    return edges.groupBy(end).agg(F.count(F.lit(1)).alias("degree")).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))


def project_path(rows: DataFrame, nodes: DataFrame, at: str, attributes: Sequence[str]) -> DataFrame:
    """Adds attributes of the node at a position, joined late so that walks carry ids only."""
    own = nodes.select(F.col("id").alias("_id"), *[F.col(a).alias(f"{at}_{a}") for a in attributes])
    return rows.join(own, rows[at] == own["_id"]).drop("_id")


def where_path(rows: DataFrame, condition: Column | str) -> DataFrame:
    return rows.where(condition)


def aggregate_paths(rows: DataFrame, by: Sequence[str], *aggregates: Column) -> DataFrame:
    return rows.groupBy(*by).agg(*aggregates)


def rank_paths(rows: DataFrame, by: Sequence[str], *order: Column | str) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return rows.withColumns({"row_number": F.row_number().over(w), "rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "quartile": F.ntile(4).over(w)})


def rollup_paths(rows: DataFrame, by: Sequence[str], *aggregates: Column, kind: str = "rollup") -> DataFrame:
    """Aggregates by rollup, cube, or grouping sets of each column alone (kind sets)."""
    if kind == "sets":
        return rows.groupingSets([[F.col(c)] for c in by], *by).agg(*aggregates)
    return getattr(rows, kind)(*by).agg(*aggregates)


def parallel_edges(edges: DataFrame) -> DataFrame:
    """(src, dst, n): pairs of nodes that several edges join."""
    return edges.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")).where("n > 1")


def collect_neighbours(edges: DataFrame, most: int = 1000) -> DataFrame:
    """(src, degree, neighbours): adjacency lists, each cut into rows of at most `most` targets (part counts from 0), so no list outgrows a row."""
    w = Window.partitionBy("src").orderBy("dst")
    numbered = edges.select("src", "dst").distinct().withColumn("part", F.floor((F.row_number().over(w) - 1) / most))
    return numbered.groupBy("src", "part").agg(F.count(F.lit(1)).alias("degree"), F.array_sort(F.collect_list("dst")).alias("neighbours"))


def order_paths(rows: DataFrame, *order: Column | str, globally: bool = True) -> DataFrame:
    """Sorted over all rows, or within each partition."""
    return rows.orderBy(*order) if globally else rows.sortWithinPartitions(*order)


def page_of_paths(rows: DataFrame, n: int, offset: int, *order: Column | str) -> DataFrame:
    """Rows offset + 1 to offset + n of a total order."""
    return rows.orderBy(*order).offset(offset).limit(n)


def running_sum(rows: DataFrame, by: Sequence[str], order: str, value: str, before: int | None = None, by_range: float | None = None) -> DataFrame:
    """Adds running: the sum over the rows before (all, or so many) or over a range of the order's values."""
    w = Window.partitionBy(*by).orderBy(order)
    w = w.rangeBetween(-by_range, 0) if by_range is not None else w.rowsBetween(Window.unboundedPreceding if before is None else -before, 0)
    return rows.withColumn("running", F.sum(value).over(w))


def open_attributes(rows: DataFrame, columns: Sequence[str], name: str = "extra") -> DataFrame:
    """Columns packed into a map of strings; nulls have no entry."""
    pairs = F.array(*[F.when(F.col(c).isNotNull(), F.struct(F.lit(c), F.col(c).cast("string"))) for c in columns])
    return rows.withColumn(name, F.map_from_entries(F.filter(pairs, lambda x: x.isNotNull()))).drop(*columns)


def attribute(column: str, name: str, kind: str = "string") -> Column:
    """An open attribute; null if it isn't there."""
    return F.try_element_at(F.col(column), F.lit(name)).cast(kind)


def top_paths(rows: DataFrame, k: int, *order: Column | str) -> DataFrame:
    return rows.orderBy(*order).limit(k)


def type_matrix(edges: DataFrame) -> DataFrame:
    """Edge counts with a column for each type, by whether the edge is directed."""
    return edges.groupBy("directed").pivot("etype").count()


def type_rows(matrix: DataFrame) -> DataFrame:
    """type_matrix() turned back: (directed, etype, count) of the cells that hold something."""
    types = [c for c in matrix.columns if c != "directed"]
    return matrix.unpivot(["directed"], types, "etype", "count").where("count is not null")


def approx_endpoints(rows: DataFrame, column: str, error: float = 0.02) -> DataFrame:
    return rows.agg(F.approx_count_distinct(column, error).alias("endpoints"))


def set_operations(a: DataFrame, b: DataFrame) -> dict[str, DataFrame]:
    return {"union_all": a.unionByName(b), "union": a.unionByName(b).distinct(), "intersect": a.intersect(b), "intersect_all": a.intersectAll(b), "except": a.subtract(b), "except_all": a.exceptAll(b)}


def prop(column: str, path: str, kind: str = "string") -> Column:
    """A field of a JSON column."""
    return F.get_json_object(column, path).cast(kind)


def variant_prop(column: str, path: str, kind: str = "string") -> Column:
    """A field of a JSON column by way of a variant; null where the text is no JSON or the field doesn't fit the type."""
    return F.try_variant_get(F.try_parse_json(F.col(column)), path, kind)


def node_id(prefix: str, key: str) -> Column:
    return F.concat(F.lit(prefix), F.col(key).cast("string"))


def id_key(column: str) -> Column:
    return F.split(column, ":")[1].cast("long")


def render_path(*columns: str) -> Column:
    return F.concat_ws(">", *columns)
