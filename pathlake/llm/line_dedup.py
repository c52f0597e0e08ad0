"""Line de-duplication with levelled sorted runs of line hashes.

A LineRuns store holds, for each level, Parquet runs of (line hash, number of documents), sorted and
dealt by hash. Each new batch of documents is merge-joined with the lines of all runs: those that no run
holds are added as the batch's own, the others as counts that add to an earlier line. So a line stands
as known in one run only. When a level holds `fanout` runs they are merged into one run of the next
level, so each hash is rewritten once per level.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pathlake.llm.common import ascii_lower, fresh_path, materialise

STRIP = " \t\n\x0b\x0c\r"


def line_key(line: Column) -> Column:
    return ascii_lower(F.trim(line, F.lit(STRIP)))


def line_hash(line: Column) -> Column:
    """128-bit hash of the line's key; null for a key shorter than one code point."""
    key = line_key(line)
    return F.when(F.length(key) >= 1, F.unhex(F.md5(key)))


def line_hashes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, h): one row for each distinct line key of each document. Null text is one empty line, which has no key."""
    line = F.explode(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n"))
    lines = docs.select(F.col(id_col).alias("_id"), line.alias("_line")).select("_id", line_hash(F.col("_line")).alias("h"))
    return lines.where("h is not null").distinct()


class LineRuns:
    """The levelled store. `levels` maps a level to the paths of its runs."""

    def __init__(self, spark: SparkSession, root: str | None = None, fanout: int = 4):
        self.spark, self.root, self.fanout = spark, root or fresh_path(spark, "line-runs"), fanout
        self.levels: dict[int, list[str]] = {}
        self._written = 0

    def _write(self, counts: DataFrame, level: int) -> None:
        """A run: rows (h, n_docs, again); again marks counts of lines that an earlier run holds."""
        path = f"{self.root}/level={level}/run-{self._written}"
        self._written += 1
        counts.select("h", "n_docs", "again").sortWithinPartitions("again", "h").write.partitionBy("again").parquet(path)  # dealt out by h already
        self.levels.setdefault(level, []).append(path)

    def _read(self, paths: list[str]) -> DataFrame:
        return reduce(DataFrame.unionByName, [self.spark.read.schema("h binary, n_docs long, again boolean").parquet(p) for p in paths])

    def _paths(self) -> list[str]:
        return [p for runs in self.levels.values() for p in runs]

    def lines(self) -> DataFrame:
        """(h): every line that the runs hold, once."""
        return self._read(self._paths()).where("not again").select("h") if self._paths() else self.spark.createDataFrame([], "h binary")

    def merged(self) -> DataFrame:
        """(h, n_docs) over all runs; several runs may hold a part of a line's count."""
        if not self._paths():
            return self.spark.createDataFrame([], "h binary, n_docs long")
        return self._read(self._paths()).groupBy("h").agg(F.sum("n_docs").alias("n_docs"))

    def unseen(self, hashes: DataFrame) -> DataFrame:
        """The rows of (id, h) whose line no run holds yet: a sort-merge anti-join."""
        return hashes.join(self.lines().hint("merge"), "h", "left_anti")

    def add(self, hashes: DataFrame) -> None:
        """Adds a batch of distinct (id, h) as a level-0 run, then merges full levels upwards.

        One merge join tells the batch's own lines from those of earlier runs.
        """
        counts = hashes.groupBy("h").agg(F.count(F.lit(1)).alias("n_docs"))
        if self._paths():
            marked = counts.join(self.lines().withColumn("_held", F.lit(True)).hint("merge"), "h", "left")
            self._write(marked.withColumn("again", F.col("_held").isNotNull()), 0)
        else:
            self._write(counts.withColumn("again", F.lit(False)), 0)
        level = 0
        while len(self.levels.get(level, ())) >= self.fanout:
            paths = self.levels.pop(level)
            self._write(self._read(paths).groupBy("h").agg(F.sum("n_docs").alias("n_docs"), F.min("again").alias("again")), level + 1)
            level += 1

    def frequent(self, min_docs: int) -> DataFrame:
        return self.merged().where(F.col("n_docs") >= min_docs).select("h")


def index_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", batches: int = 5, fanout: int = 4) -> tuple[LineRuns, DataFrame]:
    """Feeds all documents to a store in batches by id (a repeated id stays in one batch); also returns all (id, h)."""
    hashes = line_hashes(docs, id_col, text_col).withColumn("batch", F.pmod(F.hash("_id"), F.lit(batches)))
    path = fresh_path(docs.sparkSession, "line-hashes")
    hashes.write.partitionBy("batch").parquet(path)
    staged = docs.sparkSession.read.schema(hashes.schema).parquet(path)
    runs = LineRuns(docs.sparkSession, fanout=fanout)
    for b in range(batches):
        runs.add(staged.where(F.col("batch") == b).select("_id", "h"))
    return runs, staged.select("_id", "h")


def drop_frequent_lines(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    min_docs: int = 10,
    batches: int = 5,
    fanout: int = 4,
    counts: tuple[str, str] = ("n_lines", "n_dropped"),
) -> DataFrame:
    """All input columns, with the text without lines that at least min_docs documents hold, and two counts of lines.

    A line's key is the line stripped of [\\x20\\x09-\\x0D] at both ends with A-Z lower-cased; a key of no
    code points is never dropped. Documents are told apart by id: repeated rows of one id count once,
    all null ids count as one document. Null text is treated as empty and comes back as empty text.
    Input columns with the names of the counts are replaced. An empty table gives an empty result.
    """
    runs, hashes = index_lines(docs, id_col, text_col, batches, fanout)
    frequent = materialise(runs.frequent(min_docs), "frequent-lines")
    # a line in a third of all documents is a skewed join key, which the adaptive join splits
    gone = hashes.join(frequent, "h").groupBy("_id").agg(F.collect_list("h").alias("_gone"))
    gone = gone.select(F.col("_id").alias("__line_id"), F.col("_gone").alias("__line_gone"))
    left = docs.drop(*counts)
    joined = left.join(gone, left[id_col].eqNullSafe(gone["__line_id"]), "left").drop("__line_id")
    lines, dropped, kept = F.col("__lines"), F.col("__line_gone"), F.col("__lines_kept")
    stay = F.when(dropped.isNull(), lines).otherwise(F.filter(lines, lambda x: ~F.coalesce(F.array_contains(dropped, line_hash(x)), F.lit(False))))
    out = joined.withColumn("__lines", F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")).withColumn("__lines_kept", stay)
    added = {text_col: F.array_join(kept, "\n"), counts[0]: F.size(lines).cast("long"), counts[1]: (F.size(lines) - F.size(kept)).cast("long")}
    return out.withColumns(added).drop("__lines", "__lines_kept", "__line_gone")
