"""Inserts, deletes and updates of an indexed code table.

Changes lie in a delta of ``(seq, op, id, code)`` rows, the newest per id wins.  Answers are the index's, without rows
that the delta touched, plus a scan of its live inserts.  When live inserts pass the buffer's size, an index is built
on them and merged into the old one; compaction rebuilds counts from the rows that are left, so shared nodes are counted
right and those without rows go.  Every state is an immutable value: readers keep the version they began with.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import hamming
from bitnear.operators.index import CodeIndex, build_index, kept_apart, merge_indexes, with_rows, without_codes
from bitnear.operators.search import check_threshold, select_batch, select_codes
from bitnear.sources.staging import staged

DELTA = "seq long, op string, id long, code long"


@dataclass(frozen=True)
class MaintainedIndex:
    index: CodeIndex
    delta: DataFrame
    seq: int = 0
    version: int = 0
    window: int = 8
    max_depth: int | None = None

    @classmethod
    def build(cls, rows: DataFrame, bits: int, window: int = 8, max_depth: int | None = None) -> "MaintainedIndex":
        return cls(kept_apart(build_index(rows, bits, window, max_depth)), rows.sparkSession.createDataFrame([], DELTA), window=window, max_depth=max_depth)

    def _with(self, rows: DataFrame) -> "MaintainedIndex":
        return replace(self, delta=self.delta.unionByName(rows), seq=self.seq + 1)

    def insert(self, rows: DataFrame) -> "MaintainedIndex":
        """Rows ``(id, code)``; null codes are not indexed."""
        return self._with(rows.where("code is not null").select(F.lit(self.seq + 1).cast("long").alias("seq"), F.lit("insert").alias("op"), "id", "code"))

    def delete(self, ids: DataFrame) -> "MaintainedIndex":
        """Rows ``(id)``; ids that aren't there change nothing."""
        return self._with(ids.select(F.lit(self.seq + 1).cast("long").alias("seq"), F.lit("delete").alias("op"), "id", F.lit(None).cast("long").alias("code")))

    def update(self, rows: DataFrame) -> "MaintainedIndex":
        """Delete, then insert of the same ids."""
        return self.delete(rows.select("id")).insert(rows)

    def newest(self) -> DataFrame:
        """The last operation of each id."""
        return self.delta.groupBy("id").agg(F.max_by(F.struct("op", "code"), F.struct("seq", F.col("op") == "insert")).alias("x")).select("id", "x.op", "x.code")

    def live_inserts(self) -> DataFrame:
        return self.newest().where("op = 'insert'").select("id", "code")

    def deleted(self) -> DataFrame:
        """``id, deleted``: 1 for ids whose deletion took a row away, 0 for absent ones."""
        gone = self.newest().where("op = 'delete'").select("id")
        had = self.index.leaves.select("id").distinct().withColumn("deleted", F.lit(1))
        return gone.join(had, "id", "left").select("id", F.coalesce("deleted", F.lit(0)).alias("deleted"))

    def rows(self) -> DataFrame:
        """All rows as they are now."""
        kept = self.index.leaves.select("id", "code").join(self.newest().select("id"), "id", "left_anti")
        return kept.unionByName(self.live_inserts())

    def select(self, queries: DataFrame, h: int) -> DataFrame:
        check_threshold(h)
        touched = self.newest()
        old = select_batch(self.index, queries, h).join(touched.select("id"), "id", "left_anti")
        live = touched.where("op = 'insert'").select("id", "code")
        asked = queries.select("query_id", F.col("code").alias("q"))
        fresh = live.join(asked, hamming("code", "q") <= h).select("query_id", "id", hamming("code", "q").alias("dist"))  # a buffer by a query batch
        return old.select("query_id", "id", "dist").unionByName(fresh)

    def select_codes(self, queries: DataFrame, h: int) -> DataFrame:
        """``query_id, code, dist`` of the codes that rows have now."""
        found = select_codes(self.index, queries, h).select("query_id", "code", "dist")
        touched = self.newest()
        lost = self.index.leaves.join(touched.select("id"), "id", "left_semi").select("code").distinct()
        kept = self.index.leaves.join(lost, "code", "left_semi").join(touched.select("id"), "id", "left_anti").select("code").distinct()
        live = touched.where("op = 'insert'").select("code").distinct()
        asked = queries.select("query_id", F.col("code").alias("q")).where("q is not null")
        fresh = live.join(asked, hamming("code", "q") <= h).select("query_id", "code", hamming("code", "q").alias("dist"))
        return found.join(lost.join(kept, "code", "left_anti"), "code", "left_anti").select("query_id", "code", "dist").unionByName(fresh).distinct()

    def flush(self, buffer_max: int = 0) -> "MaintainedIndex":
        """Takes the delta into the index if it touches more than ``buffer_max`` ids, deletes included."""
        newest = self.newest()
        if newest.count() <= buffer_max:
            return self
        touched = newest.select("id")
        now = kept_apart(without_rows(self.index, touched))
        inserts = staged(newest.where("op = 'insert'").select("id", "code"), "inserts")
        if not inserts.isEmpty():
            now, rest = with_rows(now, inserts)
            if not rest.isEmpty():
                now = merge_indexes([now, build_index(rest, self.index.bits, self.window, self.index.depth - 1, layout=self.index.layout)])
            now = kept_apart(now)
        return replace(self, index=now, delta=self.delta.where("false"), version=self.version + 1)

    def compact(self) -> "MaintainedIndex":
        """The index of the rows that are left, by a new build."""
        fresh = kept_apart(build_index(self.rows(), self.index.bits, self.window, self.max_depth))
        return replace(self, index=fresh, delta=self.delta.where("false"), version=self.version + 1)


def without_rows(index: CodeIndex, ids: DataFrame) -> CodeIndex:
    """The index without the rows ``(id)``: their leaves go, and the codes that no other row has."""
    gone = ids.select("id").distinct()
    leaves = index.leaves.join(gone, "id", "left_anti").select("code", "id")
    had = index.leaves.join(gone, "id", "left_semi").select("code").distinct()
    dead = had.join(leaves, "code", "left_anti")
    return replace(without_codes(replace(index, leaves=None), dead), leaves=leaves)


def stored(kept: MaintainedIndex, path: str) -> MaintainedIndex:
    """The same state with its index written to ``path`` (a folder that all executors share) and read again."""
    from bitnear.sources.tables import read_index, write_index

    spark = kept.index.nodes.sparkSession
    at = write_index(kept.index, path, kept.version)
    back = read_index(spark, at)
    return replace(kept, index=replace(back, layout=kept.index.layout), delta=kept.delta)
