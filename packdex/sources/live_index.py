"""An index that changes: segments that are appended, tombstones, versions, and compaction."""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packdex.functions.payloads import SPECS
from packdex.operators.invert import vocabulary
from packdex.operators.search import union_all
from packdex.sources.index_store import StoredIndex, open_index, write_index
from packdex.sources.storage import kept


class LiveIndex:
    """Segments, each an index of its own, and the numbers of deleted records, at ``path``.

    New records get numbers above all before, so that old entries never change. Each change writes a version that lists all
    parts, committed as a whole by Spark's sink; a reader takes the last one. A batch that comes again is left out.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        self.version, self.parts, self.gone, self.batches, self.next_rec = 0, [], [], [], 1

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> LiveIndex:
        out = cls(spark, path)
        state = spark.read.schema("version bigint, state string").json(f"{path}/versions/*").orderBy(F.col("version").desc()).first()
        if state is not None:
            held = json.loads(state.state)
            out.version, out.parts, out.gone, out.batches, out.next_rec = state.version, held["parts"], held["gone"], held["batches"], held["next_rec"]
        return out

    def _commit(self) -> None:
        self.version += 1
        state = json.dumps({"parts": self.parts, "gone": self.gone, "batches": self.batches, "next_rec": self.next_rec})
        self.spark.createDataFrame([(self.version, state)], "version bigint, state string").coalesce(1).write.json(f"{self.path}/versions/{self.version}")

    def apply(self, inserted: DataFrame | None = None, deleted: DataFrame | None = None, batch_id: int | None = None, code: str = "delta") -> None:
        """One change: records (rec, text, ...) to add, whose numbers must be above all before, and numbers (rec) to drop.

        A changed record is one of each. Delta needs no statistic of what came before, so that it is the code by default.
        """
        if SPECS[code].needs_collection_stats:
            raise ValueError(f"{code} is fitted to a whole collection, which a change doesn't see")
        if batch_id is not None and batch_id in self.batches:
            return
        if inserted is not None:
            index = write_index(inserted, f"{self.path}/parts/{self.version + 1}", code=code)
            self.parts.append(index.path)
            top = index.records.agg(F.max("rec")).first()[0]
            self.next_rec = max(self.next_rec, (top or 0) + 1)
        if deleted is not None:
            to = f"{self.path}/gone/{self.version + 1}"
            deleted.select("rec").distinct().write.parquet(to)
            self.gone.append(to)
        if batch_id is not None:
            self.batches.append(batch_id)
        self._commit()

    @property
    def tombstones(self) -> DataFrame | None:
        return self.spark.read.parquet(*self.gone) if self.gone else None

    def segments(self) -> list[StoredIndex]:
        gone = self.tombstones
        opened = [open_index(self.spark, p) for p in self.parts]
        return opened if gone is None else [x.without(gone) for x in opened]

    def postings(self, positions: bool = False) -> DataFrame:
        return union_all([x.decoded(x.entries, positions) for x in self.segments()])

    def postings_of(self, words: DataFrame, positions: bool = False) -> DataFrame:
        return union_all([x.postings_of(words, positions) for x in self.segments()])

    def records(self) -> DataFrame:
        every = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), [x.records for x in self.segments()])
        return every if not self.gone else every.join(self.tombstones, "rec", "left_anti").select(*every.columns)

    def vocab(self) -> DataFrame:
        """(term, f_t, cf) over live records: the segments' vocabularies are summed, less the postings of deleted records."""
        held = union_all([open_index(self.spark, p).vocab.select("term", "f_t", "cf") for p in self.parts])
        if self.gone:
            dead = union_all([x.decoded(x.entries).join(self.tombstones, "rec", "left_semi") for x in map(lambda p: open_index(self.spark, p), self.parts)])
            held = held.union(vocabulary(dead).select("term", (-F.col("f_t")).alias("f_t"), (-F.col("cf")).alias("cf")))
        return held.groupBy("term").agg(F.sum("f_t").alias("f_t"), F.sum("cf").alias("cf")).filter("f_t > 0")

    def compact(self, code: str = "scaled") -> None:
        """All live records in one segment again, under the numbers that they have; tombstones go."""
        index = write_index(kept(self.records(), "live"), f"{self.path}/parts/{self.version + 1}", code=code)
        self.parts, self.gone = [index.path], []
        self._commit()
